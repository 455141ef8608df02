"""Which views to keep: least weighted cost under a space budget and latency limits.

The cost of a template is the rows of its smallest covering view, or the raw rows. All frames here are metadata-sized
(templates x candidates); only candidate sizes come from the data, by one grouped count each.
"""

from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.expressions import cut
from ..operators.cubes import CANDIDATES, VIEWS

#: Space budget and latency limit as multiples of the raw rows.
SPACE, LIMIT = 2.0, 0.40


def cube_rows(wide: DataFrame, names=CANDIDATES) -> DataFrame:
    """view, dims, rows: exact sizes, each by a distinct count on its keys (one shuffle of partial keys)."""
    out = None
    for name in names:
        dims, grain = VIEWS[name]
        one = wide.select(cut(F.col("ship_ts"), grain).alias("period"), *dims).distinct().agg(F.count("*").alias("rows"))
        one = one.select(F.lit(name).alias("view"), F.array(*map(F.lit, dims)).cast("array<string>").alias("dims"), "rows")
        out = one if out is None else out.unionByName(one)
    return out


def estimate_rows(wide: DataFrame, names=CANDIDATES) -> DataFrame:
    """view, rows: sizes of all candidates from one shared scan, by sketches (a first pass at scale)."""
    keys = [F.approx_count_distinct(F.xxhash64(cut(F.col("ship_ts"), VIEWS[n][1]), *VIEWS[n][0]), 0.02).alias(n) for n in names]
    one = wide.agg(*keys)
    return one.select(F.explode(F.array(*[F.struct(F.lit(n).alias("view"), F.col(n).alias("rows")) for n in names])).alias("x")).select("x.*")


def matches(templates: DataFrame, sizes: DataFrame) -> DataFrame:
    """template x candidate that covers it, with the candidate's rows."""
    return templates.crossJoin(F.broadcast(sizes)).where(F.size(F.array_except("columns", "dims")) == 0)


def template_costs(templates: DataFrame, sizes: DataFrame, raw_rows: int) -> DataFrame:
    """Per template: the cheapest covering view and its rows (raw if none)."""
    best = matches(templates, sizes).groupBy("template_id").agg(F.min(F.struct("rows", "view")).alias("b"))
    return templates.join(best, "template_id", "left").select("template_id", "columns", "weight", "sla", "n", F.coalesce("b.view", F.lit("raw")).alias("view"), F.coalesce("b.rows", F.lit(raw_rows)).alias("delta"))


def workload_cost(templates: DataFrame, sizes: DataFrame, raw_rows: int) -> DataFrame:
    return template_costs(templates, sizes, raw_rows).agg(F.sum(F.col("weight") * F.col("n") * F.col("delta")).alias("cost"))


def sla_violations(templates: DataFrame, sizes: DataFrame, raw_rows: int, limit: float = LIMIT) -> DataFrame:
    return template_costs(templates, sizes, raw_rows).where(F.col("sla") & (F.col("delta") > limit * raw_rows)).select("template_id", "view", "delta")


def space_used(sizes: DataFrame) -> DataFrame:
    return sizes.agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("space"), F.count("*").alias("n_views"))


@dataclass(frozen=True)
class Problem:
    """The optimisation on the driver: templates [(id, columns, weight * n, sla)], sizes {view: (dims, rows)}."""

    templates: tuple
    sizes: dict
    raw_rows: int
    space: float = SPACE
    limit: float = LIMIT

    def __hash__(self):
        return id(self)

    @classmethod
    def of(cls, templates: DataFrame, sizes: DataFrame, raw_rows: int, **more):
        t = tuple((r.template_id, frozenset(r.columns), r.weight * r.n, r.sla) for r in templates.collect())
        return cls(tuple(sorted(t, key=lambda x: x[0])), {r.view: (frozenset(r.dims), r.rows) for r in sizes.collect()}, raw_rows, **more)

    def delta(self, columns, chosen) -> int:
        return min([self.raw_rows, *(self.sizes[v][1] for v in chosen if columns <= self.sizes[v][0])])

    def judge(self, chosen) -> tuple[int, int, tuple[str, ...]]:
        """(cost, space, templates whose limit is broken)"""
        d = [(t, self.delta(c, chosen), w, s) for t, c, w, s in self.templates]
        return sum(w * x for _, x, w, _ in d), sum(self.sizes[v][1] for v in chosen), tuple(t for t, x, _, s in d if s and x > self.limit * self.raw_rows)


def choose_views(p: Problem, how: str = "greedy") -> tuple[str, ...]:
    """'greedy': most cost saved per row of space until nothing helps or fits, then views for broken limits.
    'exact': all subsets (15 candidates at most); least cost, then least space, limits kept if any subset can."""
    if how == "exact":
        if len(p.sizes) > 15:
            raise ValueError("exact enumeration takes 15 candidates at most")
        best = None
        for k in range(len(p.sizes) + 1):
            for chosen in combinations(sorted(p.sizes), k):
                cost, space, broken = p.judge(chosen)
                if space <= p.space * p.raw_rows and (best is None or (len(broken), cost, space) < best[0]):
                    best = (len(broken), cost, space), chosen
        return best[1]
    chosen: tuple[str, ...] = ()
    cost, space, _ = p.judge(chosen)
    while True:
        gains = []
        for v in sorted(set(p.sizes) - set(chosen)):
            c, s, _ = p.judge((*chosen, v))
            if s <= p.space * p.raw_rows and c < cost:
                gains.append(((cost - c) / max(1, s - space), v, c, s))
        if not gains:
            return tuple(sorted(add_sla_cubes(p, chosen)))
        _, v, cost, space = max(gains, key=lambda g: (g[0], g[1]))
        chosen = (*chosen, v)


def add_sla_cubes(p: Problem, chosen: tuple[str, ...]) -> tuple[str, ...]:
    """For each limit still broken, the smallest covering candidate that keeps it, while space lasts."""
    for t, columns, _, sla in p.templates:
        if sla and p.delta(columns, chosen) > p.limit * p.raw_rows:
            fit = sorted((n, v) for v, (dims, n) in p.sizes.items() if columns <= dims and n <= p.limit * p.raw_rows and v not in chosen)
            if fit and p.judge((*chosen, fit[0][1]))[1] <= p.space * p.raw_rows:
                chosen = (*chosen, fit[0][1])
    return chosen


def exact_plan(spark: SparkSession, templates: DataFrame, sizes: DataFrame, raw_rows: int, space: float = SPACE, limit: float = LIMIT) -> DataFrame:
    """The same enumeration as one Spark plan over bit masks: mask, n_views, cost, space. Candidates are numbered by name."""
    order = sorted(CANDIDATES)
    bit = F.create_map(*[F.lit(x) for i, v in enumerate(order) for x in (v, 1 << i)])
    masks = spark.range(1 << len(order)).withColumnRenamed("id", "mask")
    in_mask = lambda c: F.col("mask").bitwiseAND(c) > 0
    m = matches(templates, sizes).select("template_id", "rows", bit[F.col("view")].cast("long").alias("bit"))
    best = masks.crossJoin(F.broadcast(m)).where(in_mask(F.col("bit"))).groupBy("mask", "template_id").agg(F.min("rows").alias("rows"))
    need = masks.crossJoin(F.broadcast(templates.select("template_id", "weight", "n", "sla")))
    d = need.join(best, ["mask", "template_id"], "left").withColumn("delta", F.coalesce("rows", F.lit(raw_rows)))
    plans = d.groupBy("mask").agg(F.sum(F.col("weight") * F.col("n") * F.col("delta")).alias("cost"), F.sum((F.col("sla") & (F.col("delta") > limit * raw_rows)).cast("int")).alias("broken"))
    used = masks.crossJoin(F.broadcast(sizes.select("rows", bit[F.col("view")].cast("long").alias("bit")))).groupBy("mask").agg(F.sum(F.when(in_mask(F.col("bit")), F.col("rows")).otherwise(0)).alias("space"))
    fit = plans.join(used, "mask").where((F.col("broken") == 0) & (F.col("space") <= space * raw_rows))
    return fit.orderBy("cost", "space", "mask").limit(1).select("mask", F.bit_count("mask").cast("long").alias("n_views"), "cost", "space")


def split_gain(wide: DataFrame, whole: tuple, parts: dict[str, tuple], grain: str) -> DataFrame:
    """part, rows, whole_rows, parts_rows, pays: whether the parts together are smaller than the whole."""
    count = lambda dims: wide.select(cut(F.col("ship_ts"), grain).alias("period"), *dims).distinct().agg(F.count("*").alias("rows"))
    out = None
    for name, dims in parts.items():
        one = count(dims).select(F.lit(name).alias("part"), "rows")
        out = one if out is None else out.unionByName(one)
    total = out.agg(F.sum("rows").alias("parts_rows"))
    return out.crossJoin(F.broadcast(count(whole).select(F.col("rows").alias("whole_rows")))).crossJoin(F.broadcast(total)).withColumn("pays", F.col("parts_rows") < F.col("whole_rows"))
