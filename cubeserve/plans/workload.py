"""The query trace, its templates, and what they say about columns."""

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

#: Template -> (last k, columns beside time, under the SLA, weight). Front page 4, portal 2, others 1.
TEMPLATES = {
    "T01": (29, ("l_suppkey",), True, 4),
    "T02": (47, ("l_suppkey", "l_returnflag"), True, 2),
    "T03": (59, ("s_nation",), True, 2),
    "T04": (68, ("c_nation",), True, 2),
    "T05": (76, ("p_brand",), True, 2),
    "T06": (82, ("c_mktsegment", "c_nation"), False, 1),
    "T07": (87, ("p_brand", "p_type"), False, 1),
    "T08": (91, ("l_suppkey", "p_brand"), False, 1),
    "T09": (94, ("c_nation", "o_orderpriority"), False, 1),
    "T10": (96, ("s_nation", "l_returnflag", "l_linestatus"), False, 1),
    "T11": (97, ("o_custkey",), False, 1),
    "T12": (98, ("l_partkey", "c_nation"), False, 1),
    "T13": (99, ("l_orderkey",), False, 1),
}
TRACE_DAY = "2024-01-10"


def query_log(typed_all: DataFrame, day: str = TRACE_DAY) -> DataFrame:
    """query_id, ts, template_id, columns, weight, sla: each event of the day is a query, its template by k."""
    template, columns, weight, sla = F.lit(None), F.lit(None), F.lit(None), F.lit(None)
    for t, (last, cols, s, w) in sorted(TEMPLATES.items(), key=lambda x: -x[1][0]):
        here = F.col("k") <= last
        template, columns = F.when(here, t).otherwise(template), F.when(here, F.array(*map(F.lit, cols))).otherwise(columns)
        weight, sla = F.when(here, w).otherwise(weight), F.when(here, s).otherwise(sla)
    return typed_all.where(F.to_date("ts") == F.lit(day).cast("date")).select(F.col("event_id").alias("query_id"), "ts", template.alias("template_id"), columns.alias("columns"), weight.cast("int").alias("weight"), sla.alias("sla"))


def templates(log: DataFrame) -> DataFrame:
    """template_id, columns, weight, sla, n: metadata-sized from here on."""
    return log.groupBy("template_id", "columns", "weight", "sla").agg(F.count("*").alias("n"))


def extend_log(log: DataFrame, canned: DataFrame) -> DataFrame:
    return log.unionByName(canned)


def column_popularity(log: DataFrame) -> DataFrame:
    """column, n_queries, place: by falling number of queries, ties by name."""
    n = log.select(F.explode("columns").alias("column")).groupBy("column").agg(F.count("*").alias("n_queries"))
    return n.withColumn("place", F.row_number().over(Window.orderBy(F.desc("n_queries"), "column")))


def coverage_curve(log: DataFrame) -> DataFrame:
    """n_columns, column, n_covered, coverage: share of queries whose columns are all among the n most popular."""
    places = column_popularity(log).select("column", "place")
    t = templates(log)
    last = t.select("template_id", "n", F.explode("columns").alias("column")).join(F.broadcast(places), "column").groupBy("template_id", "n").agg(F.max("place").alias("last"))
    at = last.groupBy(F.col("last").alias("place")).agg(F.sum("n").alias("n"))
    whole = t.agg(F.sum("n").alias("total"))
    run = F.sum(F.coalesce("n", F.lit(0))).over(Window.orderBy("place"))
    return places.join(at, "place", "left").crossJoin(whole).select(F.col("place").alias("n_columns"), "column", run.alias("n_covered"), F.round(run / F.col("total"), 6).alias("coverage"))


def cooccurrence(log: DataFrame) -> DataFrame:
    """a < b, n: how many queries use both columns."""
    t = templates(log)
    side = lambda c: t.select("template_id", "n", F.explode("columns").alias(c))
    return side("a").join(side("b").drop("n"), "template_id").where("a < b").groupBy("a", "b").agg(F.sum("n").alias("n"))


def exclusive_pairs(log: DataFrame, share: float = 0.01) -> DataFrame:
    """Pairs of used columns that at most this share of all queries brings together."""
    columns = templates(log).select(F.explode("columns").alias("c")).distinct()
    pairs = columns.select(F.col("c").alias("a")).crossJoin(columns.select(F.col("c").alias("b"))).where("a < b")
    total = templates(log).agg(F.sum("n").alias("total"))
    return pairs.join(cooccurrence(log), ["a", "b"], "left").crossJoin(total).where(F.coalesce("n", F.lit(0)) <= share * F.col("total")).select("a", "b", F.coalesce("n", F.lit(0)).alias("n"))


def split_exclusive(log: DataFrame, share: float = 0.01) -> list[tuple[str, ...]]:
    """Groups of columns that are used together: columns joined by non-exclusive pairs (tens of columns, on the driver)."""
    columns = sorted(r.c for r in templates(log).select(F.explode("columns").alias("c")).distinct().collect())
    apart = {(r.a, r.b) for r in exclusive_pairs(log, share).select("a", "b").collect()}
    group = {c: {c} for c in columns}
    for i, a in enumerate(columns):
        for b in columns[i + 1 :]:
            if (a, b) not in apart and group[a] is not group[b]:
                joined = group[a] | group[b]
                for c in joined:
                    group[c] = joined
    return sorted({tuple(sorted(g)) for g in group.values()})
