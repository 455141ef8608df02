"""General operators on the given tables: scans, filters, joins, aggregations, windows, sorts, set operations, functions."""

from pyspark.sql import Window, functions as F

from ..functions.expressions import cents, cut, micros
from ..sources.tables import table
from .base import query

TYPED = "(SELECT *, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events)"


def t(spark, sf_dir, name, *columns):
    df = table(spark, sf_dir, name)
    return df.select(*columns) if columns else df


def events(spark, sf_dir):
    return t(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))


def ts(x):
    return F.lit(x).cast("timestamp_ntz")


# scans, projections, filters


@query("SELECT l_suppkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' GROUP BY ALL")
def scan_lineitem(spark, sf_dir):
    """Two columns and a pushed filter."""
    return t(spark, sf_dir, "lineitem").where(F.col("l_shipdate") >= ts("1998-01-01")).groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty"))


def _filter(name, where, cond):
    @query(f"SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE {where}", name=name)
    def run(spark, sf_dir):
        return t(spark, sf_dir, "lineitem").where(cond()).select("l_orderkey", "l_linenumber", "l_partkey")


_filter("filter_eq", "l_returnflag = 'R' AND l_linestatus = 'F'", lambda: (F.col("l_returnflag") == "R") & (F.col("l_linestatus") == "F"))
_filter("filter_date_range", "l_shipdate >= TIMESTAMP '1996-01-01' AND l_shipdate < TIMESTAMP '1996-02-01'", lambda: (F.col("l_shipdate") >= ts("1996-01-01")) & (F.col("l_shipdate") < ts("1996-02-01")))
_filter("filter_open_range", "l_shipdate >= TIMESTAMP '2001-01-01'", lambda: F.col("l_shipdate") >= ts("2001-01-01"))
_filter("filter_in", "l_suppkey IN (1, 2, 3, 5, 8) AND l_linenumber BETWEEN 2 AND 4", lambda: F.col("l_suppkey").isin(1, 2, 3, 5, 8) & F.col("l_linenumber").between(2, 4))
_filter("filter_or", "(l_returnflag = 'A' OR l_discount > 0.08) AND NOT l_linestatus = 'O'", lambda: ((F.col("l_returnflag") == "A") | (F.col("l_discount") > 0.08)) & ~(F.col("l_linestatus") == "O"))


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%1%' AND p_type LIKE 'P%'")
def filter_like(spark, sf_dir):
    return t(spark, sf_dir, "part").where(F.col("p_name").like("%1%") & F.col("p_type").like("P%")).select("p_partkey", "p_name")


@query("SELECT doc_id FROM documents LEFT JOIN labels USING (doc_id) WHERE toxic IS NULL AND lang IS NOT NULL")
def filter_null(spark, sf_dir):
    return t(spark, sf_dir, "documents", "doc_id", "lang").join(t(spark, sf_dir, "labels", "doc_id", "toxic"), "doc_id", "left").where("toxic is null and lang is not null").select("doc_id")


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY ALL HAVING count(*) >= 15")
def having(spark, sf_dir):
    return t(spark, sf_dir, "orders", "o_custkey").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 15")


@query("SELECT l_orderkey, l_linenumber, (l_returnflag = 'R')::INT AS is_returned, CAST(round(l_extendedprice * 100) AS BIGINT) AS gross_cents, CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS bulk FROM lineitem")
def project_flags(spark, sf_dir):
    q = F.col("l_quantity")
    return t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", (F.col("l_returnflag") == "R").cast("int").alias("is_returned"), cents(F.col("l_extendedprice")).alias("gross_cents"), F.when(q < 10, "small").when(q < 30, "middle").otherwise("large").alias("bulk"))


# joins


@query("SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY ALL")
def join_broadcast(spark, sf_dir):
    return t(spark, sf_dir, "supplier").join(F.broadcast(t(spark, sf_dir, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


def _big(name, hint):
    @query("SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL", name=name)
    def run(spark, sf_dir):
        return t(spark, sf_dir, "lineitem", "l_orderkey").join(t(spark, sf_dir, "orders", "o_orderkey", "o_orderpriority").hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


_big("join_sort_merge", "merge")
_big("join_shuffle_hash", "shuffle_hash")


@query("SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY ALL")
def join_left(spark, sf_dir):
    return t(spark, sf_dir, "customer", "c_custkey").join(t(spark, sf_dir, "orders", "o_custkey", "o_orderkey"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n_orders"))


_U = lambda kind: f"(SELECT user_id, count(*) AS n FROM events WHERE event_type = '{kind}' AND CAST(ts AS DATE) <= DATE '2024-01-03' GROUP BY ALL)"


def _users(spark, sf_dir, kind):
    return t(spark, sf_dir, "events", "user_id", "event_type", "ts").where((F.col("event_type") == kind) & (F.to_date("ts") <= F.lit("2024-01-03").cast("date"))).groupBy("user_id").agg(F.count("*").alias("n"))


@query(f"SELECT coalesce(a.user_id, b.user_id) AS user_id, coalesce(a.n, 0) AS views, coalesce(b.n, 0) AS clicks FROM {_U('view')} a FULL JOIN {_U('click')} b ON a.user_id = b.user_id")
def join_full(spark, sf_dir):
    a, b = _users(spark, sf_dir, "view").withColumnRenamed("n", "v"), _users(spark, sf_dir, "click").withColumnRenamed("n", "c")
    return a.join(b, "user_id", "full").select("user_id", F.coalesce("v", F.lit(0)).alias("views"), F.coalesce("c", F.lit(0)).alias("clicks"))


@query(f"SELECT coalesce(a.user_id, b.user_id) AS user_id, coalesce(b.n, 0) AS clicks FROM {_U('view')} a RIGHT JOIN {_U('click')} b ON a.user_id = b.user_id")
def join_right(spark, sf_dir):
    return _users(spark, sf_dir, "view").select("user_id").join(_users(spark, sf_dir, "click"), "user_id", "right").select("user_id", F.col("n").alias("clicks"))


@query(f"SELECT user_id, n FROM {_U('view')} WHERE user_id IN (SELECT user_id FROM {_U('purchase')})")
def join_semi(spark, sf_dir):
    return _users(spark, sf_dir, "view").join(_users(spark, sf_dir, "purchase"), "user_id", "left_semi")


@query(f"SELECT user_id, n FROM {_U('view')} WHERE user_id NOT IN (SELECT user_id FROM {_U('purchase')})")
def join_anti(spark, sf_dir):
    return _users(spark, sf_dir, "view").join(_users(spark, sf_dir, "purchase"), "user_id", "left_anti")


@query("SELECT a.event_id AS click_id, count(*) AS n_views FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 DAY AND a.ts WHERE a.event_type = 'click' AND b.event_type = 'view' GROUP BY ALL")
def join_interval(spark, sf_dir):
    """Views of the user in the day before a click; day buckets make the range an equi-join."""
    e = t(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type").withColumn("day", F.to_date("ts"))
    clicks = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("cts"), F.explode(F.array(F.date_sub("day", 1), "day")).alias("day"))
    views = e.where("event_type = 'view'").select("user_id", "ts", "day")
    near = clicks.join(views, ["user_id", "day"]).where((F.col("ts") <= F.col("cts")) & (F.col("ts") >= F.col("cts") - F.expr("INTERVAL 1 DAY")))
    return near.groupBy("click_id").agg(F.count("*").alias("n_views"))


@query("SELECT event_id AS click_id, view_id FROM (SELECT *, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_id FROM events) WHERE event_type = 'click'")
def join_asof(spark, sf_dir):
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = t(spark, sf_dir, "events", "event_id", "user_id", "ts", "event_type")
    return e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)).where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "view_id")


@query("SELECT r_name, s.n_name FROM region, (SELECT n_name, n_regionkey FROM nation) s WHERE s.n_regionkey <> r_regionkey")
def join_cross_meta(spark, sf_dir):
    return t(spark, sf_dir, "region").crossJoin(t(spark, sf_dir, "nation")).where("n_regionkey <> r_regionkey").select("r_name", "n_name")


@query("SELECT a.s AS source, a.n AS n_docs, b.n AS n_toxic FROM (SELECT nullif(source, 'src0') AS s, count(*) AS n FROM documents GROUP BY 1) a JOIN (SELECT nullif(source, 'src0') AS s, count(*) AS n FROM documents JOIN labels USING (doc_id) WHERE toxic = 1 GROUP BY 1) b ON a.s IS NOT DISTINCT FROM b.s")
def join_nullsafe(spark, sf_dir):
    docs = t(spark, sf_dir, "documents", "doc_id", F.nullif(F.col("source"), F.lit("src0")).alias("s"))
    a = docs.groupBy("s").agg(F.count("*").alias("n_docs"))
    b = docs.join(t(spark, sf_dir, "labels", "doc_id", "toxic").where("toxic = 1"), "doc_id").groupBy(F.col("s").alias("s2")).agg(F.count("*").alias("n_toxic"))
    return a.join(b, F.col("s").eqNullSafe(F.col("s2"))).select(F.col("s").alias("source"), "n_docs", "n_toxic")


@query("SELECT o.o_orderpriority, count(*) AS n FROM orders o JOIN customer c ON o.o_custkey = c.c_custkey WHERE c.c_mktsegment = 'BUILDING' GROUP BY ALL")
def join_dimension_filter(spark, sf_dir):
    customers = t(spark, sf_dir, "customer", "c_custkey", "c_mktsegment").where("c_mktsegment = 'BUILDING'")
    return t(spark, sf_dir, "orders", "o_custkey", "o_orderpriority").join(customers, F.col("o_custkey") == F.col("c_custkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


# aggregations


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty, min(l_shipdate) AS first_ship, max(l_shipdate) AS last_ship, round(avg(CAST(round(l_extendedprice * 100) AS BIGINT)), 4) AS mean_cents FROM lineitem GROUP BY ALL")
def agg_basic(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("qty"), F.min("l_shipdate").alias("first_ship"), F.max("l_shipdate").alias("last_ship"), F.round(F.avg(cents(F.col("l_extendedprice"))), 4).alias("mean_cents"))


@query("SELECT p_brand, max(p_name) AS last_name, string_agg(DISTINCT p_type, ',' ORDER BY p_type) AS types FROM part GROUP BY ALL")
def agg_sort_based(spark, sf_dir):
    return t(spark, sf_dir, "part").groupBy("p_brand").agg(F.max("p_name").alias("last_name"), F.array_join(F.sort_array(F.collect_set("p_type")), ",").alias("types"))


@query(f"SELECT k % 10 AS advertiser_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'view') AS views FROM {TYPED} GROUP BY ALL")
def agg_filtered(spark, sf_dir):
    return events(spark, sf_dir).groupBy((F.col("k") % 10).alias("advertiser_id")).agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.sum((F.col("event_type") == "view").cast("long")).alias("views"))


@query("SELECT lang, count(*) AS n_rows, count(toxic) AS n_labelled FROM documents LEFT JOIN labels USING (doc_id) GROUP BY ALL")
def agg_count_nonnull(spark, sf_dir):
    return t(spark, sf_dir, "documents", "doc_id", "lang").join(t(spark, sf_dir, "labels", "doc_id", "toxic"), "doc_id", "left").groupBy("lang").agg(F.count("*").alias("n_rows"), F.count("toxic").alias("n_labelled"))


@query("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY ALL")
def agg_distinct(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"), F.countDistinct("l_partkey").alias("parts"))


@query()
def agg_distinct_approx(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS gid FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def agg_grouping_sets(spark, sf_dir):
    df = t(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus")
    a, b = F.col("l_returnflag"), F.col("l_linestatus")
    return df.groupingSets([[a, b], [a], []], a, b).agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(spark, sf_dir):
    place = t(spark, sf_dir, "nation").join(F.broadcast(t(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return t(spark, sf_dir, "customer", "c_nationkey").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query(f"SELECT k % 10 AS advertiser_id, count(*) FILTER (event_type = 'view') AS \"view\", count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM {TYPED} GROUP BY ALL")
def agg_pivot(spark, sf_dir):
    return events(spark, sf_dir).groupBy((F.col("k") % 10).alias("advertiser_id")).pivot("event_type", ["view", "click", "purchase"]).count().na.fill(0)


@query("SELECT round(stddev_pop(n), 6) AS deviation, round(var_pop(n), 6) AS variance, max(n) AS most FROM (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY ALL)")
def agg_stats(spark, sf_dir):
    n = t(spark, sf_dir, "lineitem", "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n"))
    return n.agg(F.round(F.stddev_pop("n"), 6).alias("deviation"), F.round(F.var_pop("n"), 6).alias("variance"), F.max("n").alias("most"))


@query("SELECT user_id, arg_max(event_id, (ts, event_id)) AS last_event, arg_min(event_id, (ts, event_id)) AS first_event FROM events GROUP BY ALL")
def agg_max_by(spark, sf_dir):
    at = F.struct("ts", "event_id")
    return t(spark, sf_dir, "events", "user_id", "ts", "event_id").groupBy("user_id").agg(F.max_by("event_id", at).alias("last_event"), F.min_by("event_id", at).alias("first_event"))


@query()
def agg_percentile_approx(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("event_type").agg(F.percentile_approx("value", [0.5, 0.99], 10000).alias("value"))


# windows

@query("SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next_id FROM events")
def win_lead(spark, sf_dir):
    return t(spark, sf_dir, "events", "event_id", "user_id", "ts").select("event_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("next_id"))


@query("SELECT l_suppkey, n, rank() OVER w AS r, dense_rank() OVER w AS dr, row_number() OVER (ORDER BY n DESC, l_suppkey) AS rn, ntile(4) OVER (ORDER BY n DESC, l_suppkey) AS q FROM (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY ALL) WINDOW w AS (ORDER BY n DESC)")
def win_ranks(spark, sf_dir):
    n = t(spark, sf_dir, "lineitem", "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n"))
    w, u = Window.orderBy(F.desc("n")), Window.orderBy(F.desc("n"), "l_suppkey")
    return n.select("l_suppkey", "n", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(u).alias("rn"), F.ntile(4).over(u).alias("q"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS in_week FROM events WHERE event_type = 'click'")
def win_range_7d(spark, sf_dir):
    week = 7 * 86_400_000_000
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-week, 0)
    return t(spark, sf_dir, "events").where("event_type = 'click'").withColumn("us", micros(F.col("ts"))).select("event_id", F.count("*").over(w).alias("in_week"))


DAILY = "(SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY ALL)"


def daily(spark, sf_dir):
    return t(spark, sf_dir, "events", "ts", "event_type").groupBy(cut(F.col("ts"), "day").alias("day"), "event_type").agg(F.count("*").alias("n"))


@query(f"SELECT day, event_type, round(avg(n) OVER (PARTITION BY event_type ORDER BY day ROWS 6 PRECEDING), 6) AS mean_7 FROM {DAILY}")
def win_moving_avg(spark, sf_dir):
    return daily(spark, sf_dir).select("day", "event_type", F.round(F.avg("n").over(Window.partitionBy("event_type").orderBy("day").rowsBetween(-6, 0)), 6).alias("mean_7"))


@query("SELECT period, l_returnflag, n, n - lag(n) OVER (PARTITION BY l_returnflag ORDER BY period) AS change FROM (SELECT CAST(date_trunc('month', l_shipdate) AS DATE) AS period, l_returnflag, count(*) AS n FROM lineitem GROUP BY ALL)")
def win_mom_change(spark, sf_dir):
    n = t(spark, sf_dir, "lineitem").groupBy(cut(F.col("l_shipdate"), "month").alias("period"), "l_returnflag").agg(F.count("*").alias("n"))
    return n.select("period", "l_returnflag", "n", (F.col("n") - F.lag("n").over(Window.partitionBy("l_returnflag").orderBy("period"))).alias("change"))


@query("SELECT l_returnflag, l_linestatus, round(n / sum(n) OVER (PARTITION BY l_returnflag), 9) AS share FROM (SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ALL)")
def win_share(spark, sf_dir):
    n = t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))
    return n.select("l_returnflag", "l_linestatus", F.round(F.col("n") / F.sum("n").over(Window.partitionBy("l_returnflag")), 9).alias("share"))


@query("SELECT day, event_type, round(cume_dist() OVER (PARTITION BY event_type ORDER BY n), 9) AS cd, round(percent_rank() OVER (PARTITION BY event_type ORDER BY n), 9) AS pr FROM " + DAILY)
def win_distribution(spark, sf_dir):
    w = Window.partitionBy("event_type").orderBy("n")
    return daily(spark, sf_dir).select("day", "event_type", F.round(F.cume_dist().over(w), 9).alias("cd"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@query(f"SELECT day + i::INT AS window_end, event_type, CAST(sum(n) AS BIGINT) AS n FROM {DAILY}, range(0, 7) r(i) GROUP BY ALL")
def win_sliding(spark, sf_dir):
    """Trailing seven days, a window for each day (the batch twin of the sliding stream)."""
    e = t(spark, sf_dir, "events", "ts", "event_type")
    w = e.groupBy(F.window(e.ts.cast("timestamp"), "7 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.date_sub(F.to_date("w.end"), 1).alias("window_end"), "event_type", "n")


@query("SELECT user_id, min(ts) AS begins, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS visit FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, visit")
def win_session(spark, sf_dir):
    """Visits: a gap of thirty minutes starts a new one."""
    e = t(spark, sf_dir, "events", "ts", "user_id")
    s = e.groupBy("user_id", F.session_window(e.ts.cast("timestamp"), "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("begins"), "n")


@query("SELECT CAST(ts AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    e = t(spark, sf_dir, "events", "ts", "event_type")
    w = e.groupBy(F.window(e.ts.cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.to_date("w.start").alias("day"), "event_type", "n")


# sorts, limits, sets


@query("SELECT s_suppkey, s_name, s_acctbal FROM supplier")
def sort_report(spark, sf_dir):
    return t(spark, sf_dir, "supplier").orderBy(F.col("s_acctbal").desc_nulls_last(), "s_suppkey").select("s_suppkey", "s_name", "s_acctbal")


@query("SELECT l_suppkey, n FROM (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY ALL) ORDER BY n DESC, l_suppkey LIMIT 10 OFFSET 5")
def topk(spark, sf_dir):
    return t(spark, sf_dir, "lineitem", "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_suppkey").offset(5).limit(10)


@query(f"SELECT advertiser_id, k AS campaign_id, n FROM (SELECT *, row_number() OVER (PARTITION BY advertiser_id ORDER BY n DESC, k) AS r FROM (SELECT k % 10 AS advertiser_id, k, count(*) AS n FROM {TYPED} WHERE event_type = 'click' GROUP BY ALL)) WHERE r <= 3")
def topk_per_group(spark, sf_dir):
    n = events(spark, sf_dir).where("event_type = 'click'").groupBy((F.col("k") % 10).alias("advertiser_id"), "k").agg(F.count("*").alias("n"))
    return n.withColumn("r", F.row_number().over(Window.partitionBy("advertiser_id").orderBy(F.desc("n"), "k"))).where("r <= 3").select("advertiser_id", F.col("k").alias("campaign_id"), "n")


_D = lambda day: f"(SELECT user_id FROM events WHERE CAST(ts AS DATE) = DATE '2024-01-{day}')"


def _day(spark, sf_dir, day):
    return t(spark, sf_dir, "events", "user_id", "ts").where(F.to_date("ts") == F.lit(f"2024-01-{day}").cast("date")).select("user_id")


def _sets(name, op, f):
    @query(f"SELECT user_id FROM {_D('05')} {op} SELECT user_id FROM {_D('06')}", name=name)
    def run(spark, sf_dir):
        return f(_day(spark, sf_dir, "05"), _day(spark, sf_dir, "06"))


_sets("set_union", "UNION", lambda a, b: a.union(b).distinct())
_sets("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b))
_sets("set_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_sets("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_sets("set_except", "EXCEPT", lambda a, b: a.subtract(b))
_sets("version_diff", "EXCEPT ALL", lambda a, b: a.exceptAll(b))


# scalar functions


@query("SELECT o_orderkey, CAST(o_orderdate AS DATE) AS day, CAST(date_trunc('quarter', o_orderdate) AS DATE) AS quarter, CAST(o_orderdate + INTERVAL 10 DAY AS DATE) AS later, CAST(o_orderdate + INTERVAL 2 MONTH AS DATE) AS months_on, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, year(o_orderdate)::INT AS y, CAST(strptime('02/29/1996', '%m/%d/%Y') AS DATE) AS us_style FROM orders")
def fn_dates(spark, sf_dir):
    d = F.to_date("o_orderdate")
    return t(spark, sf_dir, "orders").select("o_orderkey", d.alias("day"), cut(F.col("o_orderdate"), "quarter").alias("quarter"), F.date_add(d, 10).alias("later"), F.add_months(d, 2).alias("months_on"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.year(d).alias("y"), F.to_date(F.lit("02/29/1996"), "MM/dd/yyyy").alias("us_style"))


@query("SELECT event_id, round(value, 2) AS r, CAST(floor(value) AS BIGINT) AS f, CAST(ceil(value) AS BIGINT) AS c, round(log10(value + 1), 9) AS lg, round(pow(value, 2), 4) AS sq, greatest(value, 50.0) AS g, least(value, 50.0) AS l, (event_id % 7)::BIGINT AS m FROM events")
def fn_math(spark, sf_dir):
    v = F.col("value")
    return t(spark, sf_dir, "events").select("event_id", F.round(v, 2).alias("r"), F.floor(v).alias("f"), F.ceil(v).alias("c"), F.round(F.log10(v + 1), 9).alias("lg"), F.round(F.pow(v, F.lit(2)), 4).alias("sq"), F.greatest(v, F.lit(50.0)).alias("g"), F.least(v, F.lit(50.0)).alias("l"), F.pmod("event_id", F.lit(7)).alias("m"))


@query("SELECT doc_id, coalesce(toxic, -1) AS toxic, nullif(lang, 'en') AS foreign_lang, CASE WHEN n_chars > 1000 THEN 'long' ELSE 'short' END AS size FROM documents LEFT JOIN labels USING (doc_id)")
def fn_conditional(spark, sf_dir):
    df = t(spark, sf_dir, "documents", "doc_id", "lang", "n_chars").join(t(spark, sf_dir, "labels", "doc_id", "toxic"), "doc_id", "left")
    return df.select("doc_id", F.coalesce("toxic", F.lit(-1)).alias("toxic"), F.nullif(F.col("lang"), F.lit("en")).alias("foreign_lang"), F.when(F.col("n_chars") > 1000, "long").otherwise("short").alias("size"))


@query("SELECT p_partkey, lower(p_name) AS lo, trim(p_brand) AS br, p_brand || '/' || p_type AS path, substring(p_name, 2, 4) AS piece, regexp_extract(p_brand, '(\\d+)', 1) AS digits, split_part(p_name, ' ', 1) AS first_word FROM part")
def fn_strings(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", F.lower("p_name").alias("lo"), F.trim("p_brand").alias("br"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.substring("p_name", 2, 4).alias("piece"), F.regexp_extract("p_brand", r"(\d+)", 1).alias("digits"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first_word"))


@query("SELECT user_id, list_sort(list(DISTINCT event_type)) AS kinds, len(list(DISTINCT event_type)) AS n, list_contains(list(event_type), 'click') AS clicked, list_sum(list_transform(list_sort(list(DISTINCT event_type)), lambda x: length(x)))::BIGINT AS letters FROM events GROUP BY ALL")
def fn_arrays(spark, sf_dir):
    kinds = t(spark, sf_dir, "events", "user_id", "event_type").groupBy("user_id").agg(F.sort_array(F.collect_set("event_type")).alias("kinds"))
    return kinds.select("user_id", "kinds", F.size("kinds").cast("long").alias("n"), F.array_contains("kinds", "click").alias("clicked"), F.aggregate(F.transform("kinds", lambda x: F.length(x).cast("long")), F.lit(0).cast("long"), lambda a, x: a + x).alias("letters"))


@query("SELECT n_nationkey, n_name AS via_map, n_name || '-' || n_regionkey AS via_struct, 2::BIGINT AS n_keys FROM nation")
def fn_maps(spark, sf_dir):
    df = t(spark, sf_dir, "nation").withColumn("m", F.create_map(F.lit("name"), F.col("n_name"), F.lit("region"), F.col("n_regionkey").cast("string"))).withColumn("s", F.named_struct(F.lit("a"), F.col("n_name"), F.lit("b"), F.col("n_regionkey")))
    return df.select("n_nationkey", F.element_at("m", "name").alias("via_map"), F.concat_ws("-", "s.a", F.col("s.b").cast("string")).alias("via_struct"), F.size(F.map_keys("m")).cast("long").alias("n_keys"))


@query(f"SELECT event_id, k, '{{\"k\":' || k || '}}' AS again FROM {TYPED}")
def fn_json(spark, sf_dir):
    s = F.from_json("props", "k int")
    return t(spark, sf_dir, "events").select("event_id", s["k"].alias("k"), F.to_json(F.struct(s["k"].alias("k"))).alias("again"))


@query("SELECT event_id, bit_count(event_id)::INT AS ones, event_id & 255 AS low, event_id << 2 AS shifted FROM events")
def fn_bits(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", F.bit_count("event_id").alias("ones"), F.col("event_id").bitwiseAND(255).alias("low"), F.shiftleft("event_id", 2).alias("shifted"))
