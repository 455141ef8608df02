"""Cubes and their joint construction."""

from pyspark.sql import functions as F

from ..functions.expressions import cut
from ..operators import cubes
from ..operators.denorm import sales_wide
from ..sources.tables import table
from .base import query, sql
from .front import ads, typed

MEASURES = ("n_lines", "n_returned", "n_filled", "qty", "gross_cents", "min_cents", "max_cents")
AGG = "CAST(sum(n_lines) AS BIGINT) AS n_lines, CAST(sum(n_returned) AS BIGINT) AS n_returned, CAST(sum(n_filled) AS BIGINT) AS n_filled, CAST(sum(qty) AS BIGINT) AS qty, CAST(sum(gross_cents) AS BIGINT) AS gross_cents, min(gross_cents) AS min_cents, max(gross_cents) AS max_cents"


def cube_sql(dims, grain="month", source="wide"):
    keys = ", ".join([f"CAST(date_trunc('{grain}', ship_ts) AS DATE) AS period", *dims])
    return sql(f"SELECT {keys}, {AGG} FROM {source} GROUP BY ALL", "wide")


@query(cube_sql(("l_suppkey",)))
def cube_supplier_month(spark, sf_dir):
    return cubes.build_cube(sales_wide(spark, sf_dir), cubes.view("cube_supplier"))


def _grain(grain):
    @query(cube_sql(("s_nation",), grain), name=f"cube_grain_{grain}")
    def run(spark, sf_dir):
        return cubes.build_cube(sales_wide(spark, sf_dir), cubes.CubeDef("g", ("s_nation",), cubes.SALES, grain))


for _g in ("day", "month", "quarter", "year"):
    _grain(_g)


@query(sql("SELECT date_trunc('hour', ts) AS period, event_type, count(*) AS n FROM typed GROUP BY ALL", "typed"))
def cube_grain_hour(spark, sf_dir):
    return typed(spark, sf_dir).groupBy(cut(F.col("ts"), "hour").alias("period"), "event_type").agg(F.count("*").alias("n"))


@query(cube_sql(("s_nation",), "year"))
def cube_from_cube(spark, sf_dir):
    fine = cubes.build_cube(sales_wide(spark, sf_dir), cubes.view("cube_supply"))
    return cubes.rollup_from(fine, cubes.CubeDef("y", ("s_nation",), cubes.SALES, "year"))


SHARED = ("cube_snation_flags", "cube_cnation", "cube_brand", "cube_snation", "cube_month")
DIMS = sorted({d for v in SHARED for d in cubes.VIEWS[v][0]})


def _united(built):
    out = None
    for name in SHARED:
        one = built[name]
        one = one.select(F.lit(name).alias("cube"), "period", *[F.col(d) if d in one.columns else F.lit(None).cast("string").alias(d) for d in DIMS], *MEASURES)
        out = one if out is None else out.unionByName(one)
    return out


_parts = [f"SELECT '{v}' AS cube, CAST(date_trunc('month', ship_ts) AS DATE) AS period, {', '.join(d if d in cubes.VIEWS[v][0] else f'CAST(NULL AS VARCHAR) AS {d}' for d in DIMS)}, {AGG} FROM wide GROUP BY {', '.join(['CAST(date_trunc(' + chr(39) + 'month' + chr(39) + ', ship_ts) AS DATE)', *cubes.VIEWS[v][0]])}" for v in SHARED]
SHARED_SQL = sql(" UNION ALL ".join(_parts), "wide")


def _shared(how):
    @query(SHARED_SQL, name=f"shared_{how}")
    def run(spark, sf_dir):
        return _united(cubes.build_cubes_shared(sales_wide(spark, sf_dir), [cubes.view(v) for v in SHARED], how))


for _how in ("grouping_sets", "lattice", "independent"):
    _shared(_how)


@query(sql(f"SELECT count(*) AS n_rows, CAST(sum(n_lines) AS BIGINT) AS n_lines, CAST(max(n_lines) AS BIGINT) AS most_lines FROM (SELECT date_trunc('month', ship_ts), {', '.join(cubes.VIEWS['cube_monolithic'][0])}, sum(n_lines) AS n_lines FROM wide GROUP BY ALL)", "wide"))
def cube_monolithic_stats(spark, sf_dir):
    whole = cubes.build_cube(sales_wide(spark, sf_dir), cubes.view("cube_monolithic"))
    return whole.agg(F.count("*").alias("n_rows"), F.sum("n_lines").alias("n_lines"), F.max("n_lines").alias("most_lines"))


@query(sql("SELECT advertiser_id, CAST(day AS DATE) AS day, count(DISTINCT user_id) AS n_distinct FROM typed GROUP BY ALL", "typed"))
def distinct_users_bitmap(spark, sf_dir):
    daily = cubes.distinct_bitmap(typed(spark, sf_dir), [F.col("advertiser_id"), F.col("day")], "user_id")
    return cubes.count_bitmaps(daily, "advertiser_id", "day")


@query(sql("SELECT advertiser_id, count(DISTINCT user_id) AS n_distinct FROM typed GROUP BY ALL", "typed"))
def distinct_users_rollup(spark, sf_dir):
    """Daily bitmaps merged over all days: distinct counts that re-aggregate."""
    daily = cubes.distinct_bitmap(typed(spark, sf_dir), [F.col("advertiser_id"), F.col("day")], "user_id")
    return cubes.count_bitmaps(daily, "advertiser_id")


@query()
def distinct_users_sketch(spark, sf_dir):
    cube = cubes.build_cube(typed(spark, sf_dir), cubes.CubeDef("u", ("advertiser_id",), (cubes.Measure("users", "user_id", "hll"),), "day", "ts"))
    return cubes.sketched(cube, ["advertiser_id"], "hll", "users")


@query()
def value_quantile_sketch(spark, sf_dir):
    cube = cubes.build_cube(typed(spark, sf_dir), cubes.CubeDef("q", ("advertiser_id",), (cubes.Measure("values", "value", "kll"),), "day", "ts"))
    return cubes.sketched(cube, ["advertiser_id"], "kll", "values")


@query("SELECT lang, source, count(*) AS n_docs, CAST(sum(n_chars) AS BIGINT) AS n_chars, CAST(sum(coalesce(toxic, 0)) AS BIGINT) AS n_toxic, CAST(sum(coalesce(quality, 0)) AS BIGINT) AS n_good FROM documents LEFT JOIN labels USING (doc_id) GROUP BY ALL")
def cube_docs(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    docs = docs.select("lang", "source", F.lit(1).cast("long").alias("n_docs"), "n_chars", F.coalesce("toxic", F.lit(0)).cast("long").alias("n_toxic"), F.coalesce("quality", F.lit(0)).cast("long").alias("n_good"))
    return cubes.build_cube(docs, cubes.CubeDef("cube_docs", ("lang", "source"), tuple(cubes.Measure(m, m) for m in ("n_docs", "n_chars", "n_toxic", "n_good")), None))


@query(sql("SELECT date_trunc('month', day)::DATE AS period, advertiser_id, CAST(sum(impressions) AS BIGINT) AS impressions, CAST(sum(clicks) AS BIGINT) AS clicks, CAST(sum(clicks_dedup) AS BIGINT) AS clicks_dedup, CAST(sum(actions) AS BIGINT) AS actions, CAST(sum(value_cents) AS BIGINT) AS value_cents FROM ads GROUP BY ALL", "ads"))
def cube_ad_month_from_day(spark, sf_dir):
    day = cubes.build_cube(ads(spark, sf_dir), cubes.CubeDef("cube_ad_day", ("advertiser_id", "campaign_id"), cubes.ADS, "day", "ts", "day"))
    return cubes.rollup_from(day, cubes.CubeDef("cube_ad_month", ("advertiser_id",), cubes.ADS, "month", "ts"))


@query(sql("SELECT day AS period, advertiser_id, CAST(sum(impressions) AS BIGINT) AS impressions, CAST(sum(clicks) AS BIGINT) AS clicks, CAST(sum(clicks_dedup) AS BIGINT) AS clicks_dedup, CAST(sum(actions) AS BIGINT) AS actions, CAST(sum(value_cents) AS BIGINT) AS value_cents FROM ads GROUP BY ALL", "ads"))
def cube_ad_advertiser_day(spark, sf_dir):
    return cubes.build_cube(ads(spark, sf_dir), cubes.CubeDef("cube_ad_advertiser_day", ("advertiser_id",), cubes.ADS, "day", "ts", "day"))
