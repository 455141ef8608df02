"""Latency and resource measures."""

from pyspark.sql import Window, functions as F

from ..functions.expressions import orders_of_magnitude
from ..sources.tables import table
from .base import query

CAP = 200.0


def latency_cdf(samples, cap: float = CAP):
    """value (capped, for plots only), share of samples at most that."""
    one = samples.select(F.least("value", F.lit(cap)).alias("value"))
    n = one.groupBy("value").agg(F.count("*").alias("n"))
    run = F.sum("n").over(Window.orderBy("value"))
    return n.crossJoin(F.broadcast(one.agg(F.count("*").alias("total")))).select("value", F.round(run / F.col("total"), 9).alias("share"))


def nearest_rank(samples, shares=(0.5, 0.99)):
    """median, p99 by nearest rank, maximum; the values are counted first, so only distinct ones are ordered."""
    n = samples.groupBy("value").agg(F.count("*").alias("n"))
    order = n.withColumn("upto", F.sum("n").over(Window.orderBy("value"))).crossJoin(F.broadcast(samples.agg(F.count("value").alias("total"))))
    at = lambda p: F.min(F.when(F.col("upto") >= F.ceil(F.col("total") * p), F.col("value")))
    return order.agg(at(shares[0]).alias("median"), at(shares[1]).alias("p99"), F.max("value").alias("slowest"), F.max("total").alias("n_queries"))


def machine_ms(jobs):
    """Slot-ms over slots of a machine; vCPU-ms over its CPUs; (latency over CPUs) times shards."""
    return jobs.withColumn("machine_ms", F.round(F.when(F.col("platform") == "sharded", F.col("latency_ms") / F.col("per_machine") * F.col("shards")).otherwise(F.col("busy_ms") / F.col("per_machine")), 6))


def samples(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", "event_type", "user_id", "value")


@query(f"SELECT value, round(sum(n) OVER (ORDER BY value) / (SELECT count(*) FROM events), 9) AS share FROM (SELECT least(value, {CAP}) AS value, count(*) AS n FROM events GROUP BY 1)", name="latency_cdf")
def _latency_cdf(spark, sf_dir):
    return latency_cdf(samples(spark, sf_dir))


@query("WITH o AS (SELECT value, row_number() OVER (ORDER BY value) AS r, count(*) OVER () AS n FROM events) SELECT min(value) FILTER (r >= ceil(n * 0.5)) AS median, min(value) FILTER (r >= ceil(n * 0.99)) AS p99, max(value) AS slowest, max(n) AS n_queries FROM o")
def latency_percentiles(spark, sf_dir):
    return nearest_rank(samples(spark, sf_dir))


@query(f"SELECT event_type AS route, count(*) AS n, round(count(*) FILTER (value > {CAP}) / count(*), 9) AS share_above FROM events GROUP BY ALL")
def tail_share(spark, sf_dir):
    return samples(spark, sf_dir).groupBy(F.col("event_type").alias("route")).agg(F.count("*").alias("n"), F.round(F.sum((F.col("value") > CAP).cast("long")) / F.count("*"), 9).alias("share_above"))


@query("SELECT a.event_type AS slow, b.event_type AS fast, CAST(floor(log10(a.v * 1000 / b.v)) AS BIGINT) AS orders FROM (SELECT event_type, max(value) AS v FROM events GROUP BY 1) a, (SELECT event_type, max(value) AS v FROM events GROUP BY 1) b WHERE a.event_type < b.event_type")
def speedup_orders(spark, sf_dir):
    top = samples(spark, sf_dir).groupBy("event_type").agg(F.max("value").alias("v"))
    a, b = top.select(F.col("event_type").alias("slow"), F.col("v").alias("x")), top.select(F.col("event_type").alias("fast"), F.col("v").alias("y"))
    return a.crossJoin(b).where("slow < fast").select("slow", "fast", orders_of_magnitude(F.col("x") * 1000, F.col("y")).alias("orders"))


JOBS = (("raw batch", "slots", 8, 0.0, 4_800_000.0, 0), ("cube scan", "cpus", 8, 0.0, 9_600.0, 0), ("routed", "sharded", 8, 8.0, 0.0, 3))


@query("SELECT job, platform, round(CASE WHEN platform = 'sharded' THEN latency_ms / per_machine * shards ELSE busy_ms / per_machine END, 6) AS machine_ms FROM (VALUES " + ", ".join(str((j, p, n, float(a), float(b), s)) for j, p, n, a, b, s in JOBS) + ") t(job, platform, per_machine, latency_ms, busy_ms, shards)", name="machine_ms")
def _machine_ms(spark, sf_dir):
    jobs = spark.createDataFrame(list(JOBS), "job string, platform string, per_machine int, latency_ms double, busy_ms double, shards int")
    return machine_ms(jobs).select("job", "platform", "machine_ms")


@query("WITH p AS (SELECT count(*) FILTER (value > 150) / count(*) AS slow FROM events) SELECT n AS shards, round(1 - pow(1 - slow, n), 9) AS any_slow FROM p, (SELECT unnest([1, 2, 4, 8, 16, 24]) AS n)")
def tail_by_shards(spark, sf_dir):
    """How likely some shard of n is slow: the tail grows with the fan-out."""
    p = samples(spark, sf_dir).agg((F.sum((F.col("value") > 150).cast("long")) / F.count("*")).alias("slow"))
    n = spark.createDataFrame([(i,) for i in (1, 2, 4, 8, 16, 24)], "shards int")
    return n.crossJoin(F.broadcast(p)).select("shards", F.round(1 - F.pow(1 - F.col("slow"), F.col("shards")), 9).alias("any_slow"))
