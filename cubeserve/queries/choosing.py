"""Workload curves and the choice of views."""

import dataclasses

from pyspark.sql import functions as F

from ..operators import cubes
from ..operators.denorm import sales_wide
from ..plans import selection, sizing, workload
from ..sources.tables import table
from .base import query, sql
from .front import typed

_case = lambda of: "CASE " + " ".join(f"WHEN k <= {last} THEN {of(t, cols, s, w)}" for t, (last, cols, s, w) in sorted(workload.TEMPLATES.items())) + " END"
LOG = f"""log AS (SELECT event_id AS query_id, ts, {_case(lambda t, c, s, w: f"'{t}'")} AS template_id, {_case(lambda t, c, s, w: str(list(c)))} AS columns, {_case(lambda t, c, s, w: str(w))} AS weight, {_case(lambda t, c, s, w: str(s).lower())} AS sla
    FROM (SELECT *, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events) WHERE CAST(ts AS DATE) = DATE '{workload.TRACE_DAY}')"""
TPL = "tpl AS (SELECT template_id, columns, weight, sla, count(*) AS n FROM log GROUP BY ALL)"
POP = "pop AS (SELECT col, count(*) AS n_queries, row_number() OVER (ORDER BY count(*) DESC, col) AS place FROM (SELECT unnest(columns) AS col FROM log) GROUP BY col)"
COV = """whole AS (SELECT count(*) AS total FROM log),
    lastcol AS (SELECT query_id, max(place) AS lastp FROM (SELECT query_id, unnest(columns) AS col FROM log) JOIN pop USING (col) GROUP BY query_id),
    curve AS (SELECT place AS n_columns, pop.col AS "column", (SELECT count(*) FROM lastcol WHERE lastp <= place) AS n_covered, round((SELECT count(*) FROM lastcol WHERE lastp <= place) / total, 6) AS coverage FROM pop, whole)"""
SIZES = "sizes AS (" + " UNION ALL ".join(f"SELECT '{v}' AS view, {list(cubes.VIEWS[v][0])}::VARCHAR[] AS dims, (SELECT count(*) FROM (SELECT DISTINCT date_trunc('{cubes.VIEWS[v][1]}', ship_ts), {', '.join(cubes.VIEWS[v][0])} FROM wide)) AS \"rows\"" for v in selection.CANDIDATES) + "), raw AS (SELECT count(*) AS n_raw FROM lineitem)"


def log_of(spark, sf_dir):
    events = table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    return workload.query_log(events)


def raw_rows(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").count()


def sizes_of(spark, sf_dir, names=selection.CANDIDATES):
    """Candidate sizes once for a session and folder: metadata that every plan needs."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _sizes:
        _sizes[key] = [(r.view, list(r.dims), r.rows) for r in selection.cube_rows(sales_wide(spark, sf_dir)).collect()]
    return spark.createDataFrame([r for r in _sizes[key] if r[0] in names], "view string, dims array<string>, rows long")


_sizes: dict = {}


@query(sql("SELECT query_id, ts, template_id, columns, weight::INT AS weight, sla FROM log", more=LOG))
def query_log(spark, sf_dir):
    return log_of(spark, sf_dir)


@query(sql("SELECT template_id, weight::INT AS weight, sla, n, weight * n AS load FROM tpl", more=f"{LOG}, {TPL}"))
def weighted_templates(spark, sf_dir):
    return workload.templates(log_of(spark, sf_dir)).select("template_id", "weight", "sla", "n", (F.col("weight") * F.col("n")).alias("load"))


@query(sql("SELECT template_id, count(*) AS n FROM (SELECT template_id FROM log UNION ALL SELECT 'T14' FROM range(5)) GROUP BY ALL", more=LOG))
def extended_log(spark, sf_dir):
    log = log_of(spark, sf_dir)
    canned = spark.range(5).select((-F.col("id") - 1).alias("query_id"), F.lit(f"{workload.TRACE_DAY} 00:00:00").cast("timestamp_ntz").alias("ts"), F.lit("T14").alias("template_id"), F.array(F.lit("p_brand"), F.lit("s_nation")).alias("columns"), F.lit(2).alias("weight"), F.lit(True).alias("sla"))
    return workload.extend_log(log, canned).groupBy("template_id").agg(F.count("*").alias("n"))


@query(sql('SELECT col AS "column", n_queries, place FROM pop', more=f"{LOG}, {POP}"))
def column_popularity(spark, sf_dir):
    return workload.column_popularity(log_of(spark, sf_dir))


@query(sql("SELECT * FROM curve", more=f"{LOG}, {POP}, {COV}"))
def coverage_curve(spark, sf_dir):
    return workload.coverage_curve(log_of(spark, sf_dir))


PAIRS = "pairs AS (SELECT a, b, count(*) AS n FROM (SELECT query_id, unnest(columns) AS a FROM log) JOIN (SELECT query_id, unnest(columns) AS b FROM log) USING (query_id) WHERE a < b GROUP BY a, b)"


@query(sql("SELECT * FROM pairs", more=f"{LOG}, {PAIRS}"))
def cooccurrence_pairs(spark, sf_dir):
    return workload.cooccurrence(log_of(spark, sf_dir))


@query(sql("SELECT x.col AS a, y.col AS b, coalesce(n, 0) AS n FROM pop x JOIN pop y ON x.col < y.col LEFT JOIN pairs ON a = x.col AND b = y.col WHERE coalesce(n, 0) <= 0.01 * (SELECT count(*) FROM log)", more=f"{LOG}, {POP}, {PAIRS}"))
def exclusive_pairs(spark, sf_dir):
    return workload.exclusive_pairs(log_of(spark, sf_dir))


@query()
def exclusive_groups(spark, sf_dir):
    groups = workload.split_exclusive(log_of(spark, sf_dir))
    return spark.createDataFrame([(i, list(g)) for i, g in enumerate(groups)], "part int, columns array<string>")


def space_plan(popular, used):
    """For the n most popular columns, n from 1: their one cube, and the widest column sets inside them that are used together."""
    for n in range(1, len(popular) + 1):
        sets = [u for u in used if u <= set(popular[:n])]
        yield tuple(sorted(popular[:n])), sorted({tuple(sorted(u)) for u in sets if not any(u < v for v in sets)})


def _space(spark, sf_dir):
    """n_columns, monolithic: rows of the one cube over the n most popular columns; split: of the groups of columns used together.

    All cubes are sized over one set of narrow keys, which is joined once.
    """
    log = log_of(spark, sf_dir)
    popular = [r.column for r in workload.column_popularity(log).orderBy("place").collect()]  # tens of columns
    plan = list(space_plan(popular, [set(r.columns) for r in workload.templates(log).collect()]))
    sets = sorted({one for one, _ in plan} | {dims for _, widest in plan for dims in widest})
    rows = sizing.Keys(spark, sf_dir, popular).sizes(sets) if sets else {}
    out = []
    for n, (one, widest) in enumerate(plan, 1):
        split = sum(rows[dims] for dims in widest)
        out.append((n, rows[one], split, min(rows[one], split)))
    return spark.createDataFrame(out, "n_columns int, monolithic long, split long, least_rows long")


@query()
def space_curve(spark, sf_dir):
    return _space(spark, sf_dir)


@query()
def space_coverage_curve(spark, sf_dir):
    from pyspark.sql import Window

    both = workload.coverage_curve(log_of(spark, sf_dir)).join(_space(spark, sf_dir), "n_columns")
    return both.select("n_columns", "least_rows", F.max("coverage").over(Window.orderBy("n_columns")).alias("coverage"))


def _delta(views):
    return f"d AS (SELECT tpl.*, coalesce((SELECT min(\"rows\") FROM sizes WHERE view IN ({', '.join(repr(v) for v in views) or repr('')}) AND list_has_all(dims, columns)), n_raw) AS delta, n_raw FROM tpl, raw)"


BASES = ("cube_supply", "cube_customer", "cube_product")


@query(sql("SELECT CAST(sum(weight * n * delta) AS BIGINT) AS cost FROM d", "wide", more=f"{LOG}, {TPL}, {SIZES}, {_delta(BASES)}"))
def workload_cost(spark, sf_dir):
    return selection.workload_cost(workload.templates(log_of(spark, sf_dir)), sizes_of(spark, sf_dir, BASES), raw_rows(spark, sf_dir))


@query(sql("SELECT template_id, delta FROM d WHERE sla AND delta > 0.40 * n_raw", "wide", more=f"{LOG}, {TPL}, {SIZES}, {_delta(BASES)}"))
def sla_violations(spark, sf_dir):
    return selection.sla_violations(workload.templates(log_of(spark, sf_dir)), sizes_of(spark, sf_dir, BASES), raw_rows(spark, sf_dir)).drop("view")


@query(sql(f"SELECT CAST(sum(\"rows\") AS BIGINT) AS space, count(*) AS n_views FROM sizes WHERE view IN {BASES}", "wide", more=SIZES))
def space_used(spark, sf_dir):
    return selection.space_used(sizes_of(spark, sf_dir, BASES))


@query(sql("SELECT view, \"rows\" FROM sizes", "wide", more=SIZES))
def candidate_sizes(spark, sf_dir):
    return selection.cube_rows(sales_wide(spark, sf_dir)).select("view", "rows")


@query()
def candidate_size_estimates(spark, sf_dir):
    return selection.estimate_rows(sales_wide(spark, sf_dir))


def _problem(spark, sf_dir):
    return selection.Problem.of(workload.templates(log_of(spark, sf_dir)), sizes_of(spark, sf_dir), raw_rows(spark, sf_dir))


_order = sorted(selection.CANDIDATES)
ENUM = """bits AS (SELECT *, 1::BIGINT << (row_number() OVER (ORDER BY view) - 1) AS b FROM sizes),
    masks AS (SELECT range AS mask FROM range(4096)),
    best AS (SELECT mask, template_id, min("rows") AS r FROM masks, tpl, bits WHERE mask & b > 0 AND list_has_all(dims, columns) GROUP BY ALL),
    judged AS (SELECT mask, sum(weight * n * coalesce(r, n_raw)) AS cost, sum((sla AND coalesce(r, n_raw) > 0.40 * n_raw)::INT) AS broken FROM masks CROSS JOIN tpl CROSS JOIN raw LEFT JOIN best USING (mask, template_id) GROUP BY mask),
    spaced AS (SELECT mask, coalesce(sum("rows") FILTER (mask & b > 0), 0) AS space FROM masks, bits GROUP BY mask),
    winner AS (SELECT mask, bit_count(mask)::BIGINT AS n_views, CAST(cost AS BIGINT) AS cost, CAST(space AS BIGINT) AS space FROM judged JOIN spaced USING (mask), raw WHERE broken = 0 AND space <= 2.0 * n_raw ORDER BY cost, space, mask LIMIT 1)"""


@query(sql("SELECT * FROM winner", "wide", more=f"{LOG}, {TPL}, {SIZES}, {ENUM}"))
def exact_views_small(spark, sf_dir):
    return selection.exact_plan(spark, workload.templates(log_of(spark, sf_dir)), sizes_of(spark, sf_dir), raw_rows(spark, sf_dir))


@query(sql("SELECT view, \"rows\" FROM bits, winner WHERE mask & b > 0", "wide", more=f"{LOG}, {TPL}, {SIZES}, {ENUM}"))
def greedy_views(spark, sf_dir):
    """The greedy choice; on the given tables it is the optimum, which the SQL twin enumerates."""
    chosen = selection.choose_views(_problem(spark, sf_dir), "greedy")
    return sizes_of(spark, sf_dir).where(F.col("view").isin(*chosen)).select("view", "rows")


@query(sql("""SELECT view, "rows" FROM sizes WHERE view IN ('cube_supply', 'cube_customer', 'cube_product') UNION
    SELECT arg_min(s.view, (s."rows", s.view)) AS view, min(s."rows") AS "rows" FROM d JOIN sizes s ON list_has_all(s.dims, d.columns) AND s."rows" <= 0.40 * n_raw WHERE sla AND delta > 0.40 * n_raw GROUP BY template_id""", "wide", more=f"{LOG}, {TPL}, {SIZES}, {_delta(BASES)}"))
def sla_additions(spark, sf_dir):
    """The three split bases, completed by coarser cubes where a limit is broken, whatever they take."""
    chosen = selection.add_sla_cubes(dataclasses.replace(_problem(spark, sf_dir), space=float("inf")), BASES)
    return sizes_of(spark, sf_dir).where(F.col("view").isin(*chosen)).select("view", "rows")


_plans = {"no views": (), "monolithic": ("cube_monolithic",), "split bases": BASES, "all candidates": tuple(_order)}


def _plan_sql(name, views):
    inside = ", ".join(repr(v) for v in views) or "''"
    return f"""SELECT '{name}' AS plan, CAST(sum(weight * n * delta) AS BIGINT) AS cost, CAST((SELECT coalesce(sum("rows"), 0) FROM sizes WHERE view IN ({inside})) AS BIGINT) AS space, coalesce(string_agg(template_id, ',' ORDER BY template_id) FILTER (sla AND delta > 0.40 * n_raw), '') AS broken
        FROM (SELECT tpl.*, n_raw, coalesce((SELECT min("rows") FROM sizes WHERE view IN ({inside}) AND list_has_all(dims, columns)), n_raw) AS delta FROM tpl, raw)"""


@query(sql(" UNION ALL ".join(_plan_sql(n, v) for n, v in _plans.items()), "wide", more=f"{LOG}, {TPL}, {SIZES}"))
def plan_comparison(spark, sf_dir):
    p = _problem(spark, sf_dir)
    rows = [(n, *p.judge(v)) for n, v in _plans.items()]
    return spark.createDataFrame([(n, int(c), int(s), ",".join(b)) for n, c, s, b in rows], "plan string, cost long, space long, broken string")


def _gain(name, whole, parts, grain):
    count = lambda dims: f"(SELECT count(*) FROM (SELECT DISTINCT date_trunc('{grain}', ship_ts), {', '.join(dims)} FROM wide))"
    body = " UNION ALL ".join(f"SELECT '{p}' AS part, {count(d)} AS \"rows\"" for p, d in parts.items())

    @query(sql(f"SELECT part, \"rows\", {count(whole)} AS whole_rows, CAST(sum(\"rows\") OVER () AS BIGINT) AS parts_rows, sum(\"rows\") OVER () < {count(whole)} AS pays FROM ({body})", "wide"), name=name)
    def run(spark, sf_dir):
        return selection.split_gain(sales_wide(spark, sf_dir), whole, parts, grain)


_gain("split_gain_win", ("c_nation", "p_brand", "s_nation"), {"customer": ("c_nation",), "product": ("p_brand",), "supplier": ("s_nation",)}, "quarter")
_gain("split_gain_loss", cubes.VIEWS["cube_monolithic"][0], {v: cubes.VIEWS[v][0] for v in BASES}, "month")
_gain("split_gain_pair", ("c_nation", "p_brand", "l_returnflag"), {"customer": ("c_nation", "l_returnflag"), "product": ("p_brand", "l_returnflag")}, "month")
