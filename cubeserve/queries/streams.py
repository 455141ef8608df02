"""Streaming queries: each feeds the events of the folder through a stream and returns what it wrote."""

import datetime as dt
import uuid

from pyspark.sql import functions as F

from ..operators.denorm import CLICK, typed_events
from ..plans.catalog import Catalog
from ..plans.maintain import AdPipeline
from ..sources import files
from ..sources.tables import table
from ..streaming import jobs
from .base import query, sql
from .front import ACTION, _any
from .maintaining import DAY_SQL, M

US = lambda d: d // dt.timedelta(microseconds=1)


def _arrivals(spark, sf_dir):
    """The events as ordered daily log files in the shared folder, and a checkpoint folder."""
    root = f"{files.shared_folder(spark)}/arriving-{uuid.uuid4().hex}"
    days = table(spark, sf_dir, "events").withColumn("d", F.to_date("ts"))
    span = days.agg(F.min("d"), F.max("d")).first()
    cut = [span[0] + dt.timedelta(days=i) for i in range(0, (span[1] - span[0]).days + 1, 10)]
    for lo in cut:  # ten days a file set: few batches
        days.where((F.col("d") >= F.lit(lo)) & (F.col("d") < F.lit(lo + dt.timedelta(days=10)))).drop("d").coalesce(1).write.mode("append").parquet(f"{root}/log")
    return f"{root}/log", f"{root}/checkpoint"


def _close(spark, sf_dir, log):
    """Ends a log by a row of no user, so late that the watermark passes all windows before it; its own window stays open."""
    events = table(spark, sf_dir, "events")
    last = events.agg((F.max("ts") + F.expr("INTERVAL 3 DAYS")).alias("ts"))
    given = {"ts": F.col("ts"), "event_type": F.lit(CLICK)}
    last.select(*[given.get(f.name, F.lit(None)).cast(f.dataType).alias(f.name) for f in events.schema]).coalesce(1).write.mode("append").parquet(log)


def _run(spark, sf_dir, make, mode="append"):
    log, checkpoint = _arrivals(spark, sf_dir)
    return jobs.run_to_memory(make(jobs.arriving(spark, log)), f"m{uuid.uuid4().hex}", checkpoint, mode)


@query(sql("SELECT day, event_type, count(*) AS n FROM typed GROUP BY ALL", "typed"))
def stream_daily_counts(spark, sf_dir):
    rows = _run(spark, sf_dir, jobs.tumbling, "complete")
    return rows.select(F.to_date("start").alias("day"), "event_type", "n")


@query(sql("SELECT day + i::INT AS window_end, event_type, CAST(sum(n) AS BIGINT) AS n FROM (SELECT day, event_type, count(*) AS n FROM typed GROUP BY ALL), range(0, 7) r(i) GROUP BY ALL", "typed"))
def stream_sliding(spark, sf_dir):
    rows = _run(spark, sf_dir, jobs.sliding, "complete")
    return rows.select(F.date_sub(F.to_date("end"), 1).alias("window_end"), "event_type", "n")


@query(sql("SELECT user_id, min(ts) AS begins, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS visit FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM typed)) GROUP BY user_id, visit", "typed"))
def stream_sessions(spark, sf_dir):
    log, checkpoint = _arrivals(spark, sf_dir)
    _close(spark, sf_dir, log)
    rows = jobs.run_to_files(jobs.sessions(jobs.arriving(spark, log)), f"{log}-sessions", checkpoint)
    return rows.select("user_id", F.col("begins").cast("timestamp_ntz").alias("begins"), "n")


@query(sql("SELECT event_id, c_mktsegment FROM typed JOIN customer ON user_id = c_custkey WHERE event_type = 'purchase'", "typed"))
def stream_static_join(spark, sf_dir):
    """Arriving beacons with the segment of their user, out of a table that does not stream."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    return _run(spark, sf_dir, lambda e: jobs.with_static(e.where("event_type = 'purchase'"), customers, "user_id", "c_custkey").select("event_id", "c_mktsegment"))


@query(sql(_any(3, "advertiser_id"), "typed"))
def stream_dedup(spark, sf_dir):
    with jobs.rocksdb(spark):
        rows = _run(spark, sf_dir, lambda e: jobs.stateful(e, ["click"], jobs.DedupAny(US(dt.timedelta(days=3))), jobs.DEDUP))
    return rows.select("event_id", "user_id", "advertiser_id", "campaign_id", F.timestamp_micros("us").cast("timestamp_ntz").alias("ts"))


@query(sql("SELECT * FROM actions", "actions"))
def stream_reconcile(spark, sf_dir):
    with jobs.rocksdb(spark):
        rows = _run(spark, sf_dir, lambda e: jobs.stateful(e, ["view", "purchase"], jobs.Reconcile(US(dt.timedelta(days=7))), jobs.MATCH))
    ntz = lambda c: F.timestamp_micros(c).cast("timestamp_ntz")
    return rows.select("beacon_id", "impression_id", "user_id", "advertiser_id", "campaign_id", ntz("beacon_us").alias("beacon_ts"), ntz("action_us").alias("action_ts")).select(*ACTION)


@query(sql("SELECT a.event_id AS view_id, b.event_id AS click_id FROM typed a JOIN typed b ON a.user_id = b.user_id AND a.advertiser_id = b.advertiser_id AND a.ts BETWEEN b.ts - INTERVAL 1 DAY AND b.ts WHERE a.event_type = 'view' AND b.event_type = 'click'", "typed"))
def stream_interval_join(spark, sf_dir):
    return _run(spark, sf_dir, jobs.views_then_clicks)


@query(sql(DAY_SQL, "ads"))
def stream_published_view(spark, sf_dir):
    """Micro-batches published as iterations: the view equals a full rebuild."""
    log, checkpoint = _arrivals(spark, sf_dir)
    catalog = Catalog(spark, f"{files.shared_folder(spark)}/streamed-{uuid.uuid4().hex}")
    q = jobs.maintain_views(jobs.arriving(spark, log), AdPipeline(catalog), checkpoint)
    q.awaitTermination()
    return catalog.read("cube_ad_day").select("period", "advertiser_id", "campaign_id", *M)
