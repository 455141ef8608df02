"""Choosing the view that answers a query, and answering it."""

from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..operators.cubes import CubeDef
from .catalog import LOCAL_ROWS, Catalog
from .spec import QuerySpec, aggregate, finish, required_columns

#: Coarseness of grains.
STEP = {"hour": 0, "day": 1, "month": 2, "quarter": 3, "year": 4}


@dataclass(frozen=True)
class ViewMeta:
    """rows: of the whole view; values: distinct counts of dimensions."""

    cube: CubeDef
    rows: int
    values: dict
    available: bool = True

    def __hash__(self):
        return hash(self.cube.name)

    @property
    def name(self):
        return self.cube.name

    def breadth(self) -> float:
        out = 1.0
        for d in self.cube.dims:
            out *= self.values.get(d, 1)
        return out


def on_edge(ts: str | None, grain: str) -> bool:
    """Whether a range end (ISO text) lies on the edge of a grain."""
    if ts is None:
        return True
    day, _, clock = ts.partition(" ")
    y, m, d = (day + "-01-01")[:10].split("-")
    if clock.strip("0:. "):
        return grain == "hour" and not clock[3:].strip("0:. ")
    return {"hour": True, "day": True, "month": d == "01", "quarter": d == "01" and m in ("01", "04", "07", "10"), "year": d == "01" and m == "01"}[grain]


def fits(spec: QuerySpec, cube: CubeDef) -> bool:
    """The view has all columns and measures, and its grain is fine enough for the range and the grouping."""
    if not required_columns(spec) <= set(cube.dims):
        return False
    stored = {m.name for m in cube.measures}
    if not {c for _, _, c in spec.measures} <= stored:
        return False
    if cube.grain is None:
        return spec.lo is None and spec.hi is None and spec.grain is None
    return on_edge(spec.lo, cube.grain) and on_edge(spec.hi, cube.grain) and (spec.grain is None or STEP[spec.grain] >= STEP[cube.grain])


def covering_views(spec: QuerySpec, views: list[ViewMeta]) -> list[ViewMeta]:
    return [v for v in views if v.available and fits(spec, v.cube)]


def choose_view(spec: QuerySpec, views: list[ViewMeta], how: str = "dims+card", ranked: tuple[str, ...] = ()) -> ViewMeta | None:
    """The smallest covering view, or None for the raw route.

    'dims': fewest dimensions; 'dims+card': ties by the product of distinct values, rows, name; 'ranked': ties by the
    highest-ranked dimension of a fixed list; 'rows': fewest rows (the oracle choice).
    """
    fit = covering_views(spec, views)
    grain = lambda v: -STEP.get(v.cube.grain or "year", 4)  # noqa: E731  a coarser grain first
    order = {
        "dims": lambda v: (len(v.cube.dims), grain(v), v.name),
        "dims+card": lambda v: (len(v.cube.dims), grain(v), v.breadth(), v.rows, v.name),
        "ranked": lambda v: (len(v.cube.dims), grain(v), -min((ranked.index(d) for d in v.cube.dims if d in ranked), default=len(ranked)), v.name),
        "rows": lambda v: (v.rows, v.name),
    }[how]
    return min(fit, key=order) if fit else None


def explain_route(spec: QuerySpec, views: list[ViewMeta], how: str = "dims+card") -> list[tuple[str, str]]:
    """(view, reason) for every view."""
    chosen = choose_view(spec, views, how)
    out = []
    for v in sorted(views, key=lambda v: v.name):
        lacking = sorted(required_columns(spec) - set(v.cube.dims))
        out.append((v.name, "chosen" if v is chosen else "unavailable" if not v.available else f"lacks {', '.join(lacking)}" if lacking else "grain or measure" if not fits(spec, v.cube) else "larger"))
    return out


def execute(spec: QuerySpec, catalog: Catalog, view: ViewMeta, manifest: int | None = None) -> DataFrame:
    """One plan over the pinned shards of the range: local partial aggregation, then the final one.

    Shards of few rows in all need no second phase: one task, no exchange. The manifest tells their rows; more are
    read in parallel, fragment by fragment.
    """
    rows = catalog.read(view.name, manifest, spec.lo, spec.hi)
    if catalog.rows(view.name, manifest, spec.lo, spec.hi) <= LOCAL_ROWS:
        rows = rows.coalesce(1)
    return aggregate(rows, spec, "period")


def execute_fragments(spec: QuerySpec, catalog: Catalog, view: ViewMeta) -> DataFrame:
    """The same with one explicit sub-query for each shard, united and finished: proves that fragments add up."""
    parts = []
    for s in catalog.shards_in(view.name, None, spec.lo, spec.hi):
        one = catalog.spark.read.schema(catalog.schema(view.name)).parquet(f"{catalog.root}/{view.name}/v={s.version}/bucket={s.bucket}")
        parts.append(aggregate(one, spec, "period", final=False))
    if not parts:
        return aggregate(catalog.read(view.name, None, spec.lo, spec.hi), spec, "period")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return finish(out, spec)


def mixed_grain(spec: QuerySpec, catalog: Catalog, coarse: ViewMeta, fine: ViewMeta) -> DataFrame:
    """Whole months from the coarse view, the days at both ends from the fine one."""
    first, last = _month_edge(spec.lo, up=True), _month_edge(spec.hi, up=False)
    if first >= last:
        return execute(spec, catalog, fine)
    piece = lambda v, lo, hi: aggregate(catalog.read(v.name, None, lo, hi), QuerySpec(spec.group, spec.measures, spec.filters, lo, hi, spec.grain), "period", final=False)
    out = piece(coarse, first, last)
    if spec.lo < first:
        out = out.unionByName(piece(fine, spec.lo, first))
    if last < spec.hi:
        out = out.unionByName(piece(fine, last, spec.hi))
    return finish(out, spec)


def _month_edge(day: str, up: bool) -> str:
    y, m, d = int(day[:4]), int(day[5:7]), int(day[8:10])
    if up and d > 1:
        y, m = (y + 1, 1) if m == 12 else (y, m + 1)
    return f"{y:04d}-{m:02d}-01"


def raw_plan(spec: QuerySpec, wide: DataFrame, time: str = "ship_ts") -> DataFrame:
    """The raw route: joins, scan, filter and aggregation at query time."""
    return aggregate(wide, spec, time)


def route(spec: QuerySpec, catalog: Catalog, views: list[ViewMeta], wide, how: str = "dims+card", exclude=()) -> tuple[str, DataFrame]:
    """(name of the view or 'raw', answer)."""
    chosen = choose_view(spec, [v for v in views if v.name not in exclude], how)
    return (chosen.name, execute(spec, catalog, chosen)) if chosen else ("raw", raw_plan(spec, wide()))
