"""Cubes: user-declared roll-ups of a wide frame, built alone, from finer cubes, or many from one scan."""

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F

from ..functions.expressions import cut


@dataclass(frozen=True)
class Measure:
    """An aggregate kept in a cube. kind: sum, min, max (re-aggregate as themselves), hll, bitmap, kll (merge sketches)."""

    name: str
    column: str
    kind: str = "sum"

    def first(self) -> Column:
        """From rows of the wide frame."""
        c = F.col(self.column)
        made = {"sum": F.sum, "min": F.min, "max": F.max, "hll": F.hll_sketch_agg, "kll": lambda x: F.kll_sketch_agg_double(x.cast("double"))}
        if self.kind not in made:
            raise ValueError(f"measure {self.name}: kind {self.kind!r}")
        return made[self.kind](c).alias(self.name)

    def again(self) -> Column:
        """From partial results of a finer cube."""
        c = F.col(self.name)
        made = {"sum": F.sum, "min": F.min, "max": F.max, "hll": F.hll_union_agg, "kll": F.kll_merge_agg_double}
        return made[self.kind](c).alias(self.name)


#: Measures of the two wide frames.
SALES = (Measure("n_lines", "n_lines"), Measure("n_returned", "n_returned"), Measure("n_filled", "n_filled"), Measure("qty", "qty"), Measure("gross_cents", "gross_cents"), Measure("min_cents", "gross_cents", "min"), Measure("max_cents", "gross_cents", "max"))
ADS = tuple(Measure(m, m) for m in ("impressions", "clicks", "clicks_dedup", "actions", "value_cents"))


@dataclass(frozen=True)
class CubeDef:
    name: str
    dims: tuple[str, ...]
    measures: tuple[Measure, ...] = SALES
    grain: str | None = "month"
    time: str = "ship_ts"
    shard: str = "year"
    extra: dict = field(default_factory=dict, compare=False)

    def check(self, wide: DataFrame) -> "CubeDef":
        missing = ({*self.dims, *(m.column for m in self.measures)} | ({self.time} if self.grain else set())) - set(wide.columns)
        if missing:
            raise ValueError(f"cube {self.name}: no column {sorted(missing)}")
        return self


def build_cube(wide: DataFrame, cube: CubeDef) -> DataFrame:
    """Columns: period (start of the grain, absent without time), dimensions, measures."""
    cube.check(wide)
    period = [cut(F.col(cube.time), cube.grain).alias("period")] if cube.grain else []
    return wide.groupBy(*period, *cube.dims).agg(*[m.first() for m in cube.measures])


def rollup_from(finer: DataFrame, cube: CubeDef) -> DataFrame:
    """A coarser cube out of a finer one's partial results."""
    period = [cut(F.col("period"), cube.grain).alias("period")] if cube.grain else []
    return finer.groupBy(*period, *cube.dims).agg(*[m.again() for m in cube.measures])


def build_cubes_shared(wide: DataFrame, cubes: list[CubeDef], how: str = "grouping_sets") -> dict[str, DataFrame]:
    """Many cubes of one grain. 'grouping_sets': one scan and one shuffle; 'lattice': each from its smallest parent
    among those already made, so the wide frame is read for the roots only; 'independent': a scan for each."""
    if len({(c.grain, c.time, c.measures) for c in cubes}) != 1:
        raise ValueError("cubes built together share grain, time and measures")
    for c in cubes:
        c.check(wide)
    if how == "independent":
        return {c.name: build_cube(wide, c) for c in cubes}
    if how == "grouping_sets":
        return _grouping_sets(wide, cubes)
    if how != "lattice":
        raise ValueError(how)
    made: dict[str, DataFrame] = {}
    for c in sorted(cubes, key=lambda c: (-len(c.dims), c.name)):
        parents = [p for p in cubes if p.name in made and set(c.dims) < set(p.dims)]
        made[c.name] = rollup_from(made[min(parents, key=lambda p: (len(p.dims), p.name)).name], c) if parents else build_cube(wide, c)
    return made


def _grouping_sets(wide: DataFrame, cubes: list[CubeDef]) -> dict[str, DataFrame]:
    first = cubes[0]
    dims = sorted({d for c in cubes for d in c.dims})
    base = wide.withColumn("period", cut(F.col(first.time), first.grain))
    sets = [[F.col("period"), *map(F.col, c.dims)] for c in cubes]
    every = base.groupingSets(sets, "period", *dims).agg(F.grouping_id().alias("_set"), *[m.first() for m in first.measures])
    # a column's bit is set if the set leaves it out; the first column has the highest bit
    code = lambda c: sum(1 << (len(dims) - 1 - i) for i, d in enumerate(dims) if d not in c.dims)
    return {c.name: every.where(F.col("_set") == code(c)).select("period", *c.dims, *[m.name for m in first.measures]) for c in cubes}


def distinct_bitmap(wide: DataFrame, keys: list[Column], ident: str) -> DataFrame:
    """Exact distinct counts that merge: bitmaps of a numeric id, by bucket of ids. Columns: keys, bucket, bits."""
    n = F.col(ident)
    return wide.groupBy(*keys, F.bitmap_bucket_number(n).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(n)).alias("bits"))


def count_bitmaps(bitmaps: DataFrame, *keys: str) -> DataFrame:
    merged = bitmaps.groupBy(*keys, "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return merged.groupBy(*keys).agg(F.sum(F.bitmap_count("bits")).alias("n_distinct"))


def sketched(cube: DataFrame, keys: list[str], kind: str, name: str, at: float = 0.5) -> DataFrame:
    """Reads a sketch measure: distinct count (hll) or quantile (kll)."""
    if kind == "hll":
        return cube.groupBy(*keys).agg(F.hll_sketch_estimate(F.hll_union_agg(name)).alias("estimate"))
    return cube.groupBy(*keys).agg(F.kll_sketch_get_quantile_double(F.kll_merge_agg_double(name), F.lit(at)).alias("estimate"))


#: The view catalogue over sales_wide (name -> dimensions, grain).
VIEWS = {
    "cube_supply": (("l_suppkey", "s_nation", "l_returnflag", "l_linestatus"), "month"),
    "cube_customer": (("c_nation", "c_mktsegment", "o_orderpriority"), "month"),
    "cube_product": (("p_brand", "p_type"), "month"),
    "cube_supplier_brand": (("l_suppkey", "p_brand"), "month"),
    "cube_supplier": (("l_suppkey",), "month"),
    "cube_supplier_flag": (("l_suppkey", "l_returnflag"), "month"),
    "cube_snation_flags": (("s_nation", "l_returnflag", "l_linestatus"), "month"),
    "cube_cnation": (("c_nation",), "month"),
    "cube_brand": (("p_brand",), "month"),
    "cube_snation": (("s_nation",), "month"),
    "cube_month": ((), "month"),
    "cube_supplier_day": (("l_suppkey",), "day"),
    "cube_monolithic": (("l_suppkey", "s_nation", "l_returnflag", "l_linestatus", "c_nation", "c_mktsegment", "o_orderpriority", "p_brand", "p_type"), "month"),
    "cube_customer_key": (("o_custkey",), "month"),
}
#: Which of them the query server may use, and which are candidates of the view selection.
SERVED = tuple(v for v in VIEWS if v not in ("cube_monolithic", "cube_customer_key"))
CANDIDATES = tuple(v for v in VIEWS if v not in ("cube_month", "cube_supplier_day"))


#: Views whose shards are months; the others have a shard a year.
MONTHLY = ("cube_supplier", "cube_supplier_flag", "cube_supplier_day")


def view(name: str) -> CubeDef:
    dims, grain = VIEWS[name]
    return CubeDef(name, dims, SALES, grain, shard="month" if name in MONTHLY else "year")
