"""Maintenance, placement, faults."""

import uuid

from pyspark.sql import functions as F

from ..functions.expressions import cut
from ..operators import cubes, dedup, reconcile
from ..operators.denorm import ad_wide
from ..plans import maintain, placement
from ..plans.catalog import Catalog
from ..sources import files
from ..sources.tables import table
from .base import query, sql
from .front import ads, facts, typed

BATCHES = (("2024-01-01", "2024-01-11"), ("2024-01-11", "2024-01-21"), ("2024-01-21", "2100-01-01"))
M = ("impressions", "clicks", "clicks_dedup", "actions", "value_cents")
SUMS = ", ".join(f"CAST(sum({m}) AS BIGINT) AS {m}" for m in M)
DAY_SQL = f"SELECT day AS period, advertiser_id, campaign_id, {SUMS} FROM ads GROUP BY ALL"


def span(df, lo, hi):
    return df.where((F.col("ts") >= F.lit(lo).cast("timestamp_ntz")) & (F.col("ts") < F.lit(hi).cast("timestamp_ntz")))


def iterated(spark, sf_dir, upto=3):
    """(catalogue, touched buckets of each iteration) after iterations over the batches."""
    key = (spark.sparkContext.applicationId, sf_dir, upto)
    if key not in _done:
        catalog = Catalog(spark, f"{files.shared_folder(spark)}/ads-{uuid.uuid4().hex}")
        pipeline = maintain.AdPipeline(catalog)
        events = typed(spark, sf_dir)
        _done[key] = catalog, [pipeline.run_iteration(i, span(events, lo, hi)) for i, (lo, hi) in enumerate(BATCHES[:upto])]
    return _done[key]


_done: dict = {}


@query(sql(DAY_SQL, "ads"))
def delta_equals_full(spark, sf_dir):
    catalog, _ = iterated(spark, sf_dir)
    return catalog.read("cube_ad_day").select("period", "advertiser_id", "campaign_id", *M)


BATCH = "CASE WHEN {0} < TIMESTAMP '2024-01-11' THEN 0 WHEN {0} < TIMESTAMP '2024-01-21' THEN 1 ELSE 2 END"
DELTA = f"""delta AS (SELECT {BATCH.format('ts')} AS batch, day, advertiser_id, campaign_id FROM typed
    UNION ALL SELECT {BATCH.format('beacon_ts')}, CAST(action_ts AS DATE), advertiser_id, campaign_id FROM actions)"""


@query(sql("SELECT batch::INT AS batch, strftime(day, '%Y-%m-%d') AS bucket FROM delta GROUP BY ALL", "typed", "actions", more=DELTA))
def touched_buckets(spark, sf_dir):
    _, touched = iterated(spark, sf_dir)
    return spark.createDataFrame([(i, b) for i, t in enumerate(touched) for b in t], "batch int, bucket string")


@query(sql(f"SELECT {BATCH.format('ts')} AS batch, count(*) AS n_events, count(DISTINCT day) AS n_days FROM typed GROUP BY ALL", "typed"))
def iteration_batches(spark, sf_dir):
    batch = F.when(F.col("ts") < F.lit("2024-01-11").cast("timestamp_ntz"), 0).when(F.col("ts") < F.lit("2024-01-21").cast("timestamp_ntz"), 1).otherwise(2)
    return typed(spark, sf_dir).groupBy(batch.alias("batch")).agg(F.count("*").alias("n_events"), F.countDistinct("day").alias("n_days"))


VOLUME = "changed AS (SELECT day, count(DISTINCT (advertiser_id, campaign_id)) AS changed FROM delta WHERE batch = 2 GROUP BY day), shard AS (SELECT day, count(DISTINCT (advertiser_id, campaign_id)) AS shard_rows FROM ads GROUP BY day)"


@query(sql("SELECT strftime(day, '%Y-%m-%d') AS bucket, changed AS changed_rows, shard_rows, round(shard_rows / changed, 6) AS amplification FROM changed JOIN shard USING (day)", "ads", more=f"{DELTA}, {VOLUME}"))
def rewritten_shards(spark, sf_dir):
    """The third iteration: rows of each rewritten shard over rows that changed in it."""
    catalog, touched = iterated(spark, sf_dir)
    impressions, clicks, beacons = facts(spark, sf_dir)
    lo, hi = BATCHES[2]
    late = span(reconcile.reconcile_actions(impressions, beacons).withColumnRenamed("beacon_ts", "ts"), lo, hi).select(cut(F.col("action_ts"), "day").alias("period"), "advertiser_id", "campaign_id")
    changed = span(typed(spark, sf_dir), lo, hi).select(F.col("day").alias("period"), "advertiser_id", "campaign_id").union(late).distinct()
    keyed = lambda df, name: df.groupBy(F.date_format("period", "yyyy-MM-dd").alias("bucket")).agg(F.count("*").alias(name))
    both = keyed(changed, "changed_rows").join(keyed(catalog.read("cube_ad_day"), "shard_rows"), "bucket")
    return both.withColumn("amplification", F.round(F.col("shard_rows") / F.col("changed_rows"), 6))


@query(sql("SELECT 2 AS batch, CAST(sum(shard_rows) AS BIGINT) AS rows_written, CAST(sum(shard_rows) * 2 AS BIGINT) AS rows_loaded, count(*) AS n_shards FROM changed JOIN shard USING (day)", "ads", more=f"{DELTA}, {VOLUME}"))
def iteration_volume(spark, sf_dir):
    """Rows that the third iteration wrote, and loaded with two-way replication."""
    catalog, touched = iterated(spark, sf_dir)
    shards = catalog.manifest("cube_ad_day")
    n = sum(shards[b].rows for b in touched[2])
    return spark.createDataFrame([(2, n, n * placement.RF, len(touched[2]))], "batch int, rows_written long, rows_loaded long, n_shards long")


def _before(ts):
    return sql(DAY_SQL, "ads").replace("FROM events WHERE", f"FROM events WHERE ts < TIMESTAMP '{ts}' AND")


@query(_before("2024-01-21"))
def stale_read(spark, sf_dir):
    """A client that holds the manifest before the last switch still reads what it stood for."""
    catalog, _ = iterated(spark, sf_dir)
    return catalog.read("cube_ad_day", catalog.manifest_ids("cube_ad_day")[-2]).select("period", "advertiser_id", "campaign_id", *M)


@query(sql("SELECT m::INT AS manifest, strftime(day, '%Y-%m-%d') AS bucket, (max(batch) + 1)::INT AS version, count(DISTINCT (advertiser_id, campaign_id)) AS \"rows\" FROM delta, (SELECT unnest([2, 3]) AS m) WHERE batch < m GROUP BY m, day", "typed", "actions", more=DELTA))
def snapshot_read(spark, sf_dir):
    catalog, _ = iterated(spark, sf_dir)
    ids = catalog.manifest_ids("cube_ad_day")
    rows = [(i, s.bucket, s.version, s.rows) for i in ids for s in catalog.manifest("cube_ad_day", i).values()]
    return spark.createDataFrame(rows, "manifest int, bucket string, version int, rows long")


@query(sql(f"SELECT * FROM ({DAY_SQL}) WHERE period >= DATE '2024-01-15'", "ads"))
def retention_purge(spark, sf_dir):
    """A retention of sixteen days: a manifest without the older buckets, which a plain read then follows."""
    catalog = Catalog(spark, f"{files.shared_folder(spark)}/kept-{uuid.uuid4().hex}")
    catalog.publish(maintain.AD_DAY, cubes.build_cube(ads(spark, sf_dir), maintain.AD_DAY))
    view = catalog.read("cube_ad_day", catalog.purge("cube_ad_day", "2024-01-15"))
    return view.select("period", "advertiser_id", "campaign_id", *M)


@query(sql(DAY_SQL, "ads"))
def upsert_equals_rewrite(spark, sf_dir):
    """Record-by-record upsert of the last batch into the view before it gives the same rows as rewriting shards."""
    catalog, _ = iterated(spark, sf_dir)
    old = catalog.read("cube_ad_day", catalog.manifest_ids("cube_ad_day")[-2])
    lo, hi = BATCHES[2]
    impressions, clicks, beacons = facts(spark, sf_dir)
    kept = span(dedup.dedup_clicks(clicks).where("not is_dup"), lo, hi)
    late = reconcile.reconcile_actions(impressions, beacons)
    late = late.where(F.col("beacon_ts") >= F.lit(lo).cast("timestamp_ntz"))
    delta = cubes.build_cube(ad_wide(kept, span(typed(spark, sf_dir), lo, hi), late), maintain.AD_DAY)
    return maintain.upsert(old, delta, maintain.AD_DAY).select("period", "advertiser_id", "campaign_id", *M)


@query(sql(DAY_SQL, "ads"))
def rebuild_equals_delta(spark, sf_dir):
    """Rebuilding the whole view over what two iterations have left gives the rows that the third one would."""
    catalog = Catalog(spark, f"{files.shared_folder(spark)}/rebuilt-{uuid.uuid4().hex}")
    events = typed(spark, sf_dir)
    pipeline = maintain.AdPipeline(catalog)
    for i, (lo, hi) in enumerate(BATCHES[:2]):
        pipeline.run_iteration(i, span(events, lo, hi))
    maintain.rebuild(catalog, maintain.AD_DAY, ads(spark, sf_dir))
    return catalog.read("cube_ad_day").select("period", "advertiser_id", "campaign_id", *M)


ARRIVALS = ("2000-01-01", "2024-01-06", "2024-01-11", "2024-01-16", "2024-01-21", "2024-01-26", "2100-01-01")


@query(sql(DAY_SQL, "ads"))
def eager_equals_full(spark, sf_dir):
    """An iteration for every five days of arrivals, instead of one when a job falls due."""
    catalog = Catalog(spark, f"{files.shared_folder(spark)}/eager-{uuid.uuid4().hex}")
    events = typed(spark, sf_dir)
    maintain.eager(catalog, [(i, span(events, lo, hi)) for i, (lo, hi) in enumerate(zip(ARRIVALS, ARRIVALS[1:]))])
    return catalog.read("cube_ad_day").select("period", "advertiser_id", "campaign_id", *M)


@query(sql("SELECT strftime(day, '%Y-%m-%d') AS bucket, 3 AS version FROM delta WHERE batch = 2 GROUP BY ALL", "typed", "actions", more=DELTA))
def node_pickup(spark, sf_dir):
    """What a node loads that polls the manifest after the third iteration and holds the second's shards."""
    catalog, _ = iterated(spark, sf_dir)
    before, newest = (catalog.manifest("cube_ad_day", i) for i in catalog.manifest_ids("cube_ad_day")[-2:])
    return spark.createDataFrame(placement.pick_up(before, newest), "bucket string, version int")


JOBS = (("cube_ad_day", 1, "2024-01-30"), ("cube_ad_month", 30, "2024-01-05"), ("cube_supplier", 30, "2023-12-31"), ("cube_supplier_day", 1, "2024-01-31"))


@query("SELECT job, CAST(last_run + every_days::INT AS DATE) AS due FROM (VALUES " + ", ".join(f"('{j}', {n}, DATE '{d}')" for j, n, d in JOBS) + ") t(job, every_days, last_run) WHERE DATE '2024-01-31' - last_run >= every_days")
def due_jobs(spark, sf_dir):
    schedule = spark.createDataFrame(list(JOBS), "job string, every_days int, last_run string").withColumn("last_run", F.col("last_run").cast("date"))
    return maintain.due_jobs(schedule, "2024-01-31")


SHARDS = "shards AS (SELECT strftime(ship_ts, '%Y-%m') AS shard, count(DISTINCT l_suppkey) AS \"rows\" FROM wide GROUP BY ALL)"
MAN = 'man AS (SELECT shard, unnest(range(1, 2 + "rows" % 4)) AS version FROM shards)'


def shards_of(spark, sf_dir):
    lines = table(spark, sf_dir, "lineitem")
    return lines.select(F.date_format("l_shipdate", "yyyy-MM").alias("shard"), "l_suppkey").distinct().groupBy("shard").agg(F.count("*").alias("rows"))


def manifest_of(spark, sf_dir):
    return shards_of(spark, sf_dir).select("shard", F.explode(F.sequence(F.lit(1).cast("long"), F.col("rows") % 4 + 1)).alias("version"))


@query(sql("SELECT shard, version FROM (SELECT *, dense_rank() OVER (PARTITION BY shard ORDER BY version DESC) AS p FROM man) WHERE p > 2", "wide", more=f"{SHARDS}, {MAN}"))
def versions_to_drop(spark, sf_dir):
    return maintain.versions_to_drop(manifest_of(spark, sf_dir))


@query(sql("SELECT shard, version FROM (SELECT shard, max(version) AS version FROM man GROUP BY shard) WHERE version % 2 = 1", "wide", more=f"{SHARDS}, {MAN}"))
def missing_outputs(spark, sf_dir):
    """The outputs of an iteration that broke off after the even ones."""
    expected = manifest_of(spark, sf_dir).groupBy("shard").agg(F.max("version").alias("version"))
    return maintain.missing_outputs(expected, expected.where("version % 2 = 0"))


@query(sql('SELECT shard, "rows" FROM shards', "wide", more=SHARDS))
def shard_sizes(spark, sf_dir):
    return shards_of(spark, sf_dir)


PLACED = 'ranked AS (SELECT *, row_number() OVER (ORDER BY "rows" DESC, shard) - 1 AS r FROM shards), placed AS (SELECT shard, "rows", (CASE WHEN (r // 40) % 2 = 0 THEN r % 40 ELSE 39 - r % 40 END)::INT AS node FROM ranked)'
REPL = 'repl AS (SELECT shard, "rows", replica::INT AS replica, ((node + replica * 20) % 40)::INT AS node FROM placed, (SELECT unnest([0, 1]) AS replica))'


@query(sql("SELECT * FROM placed", "wide", more=f"{SHARDS}, {PLACED}"))
def placement_serpentine(spark, sf_dir):
    return placement.place(shards_of(spark, sf_dir))


@query(sql("SELECT * FROM repl", "wide", more=f"{SHARDS}, {PLACED}, {REPL}"))
def replica_placement(spark, sf_dir):
    return placement.replicas(placement.place(shards_of(spark, sf_dir)))


@query(sql('SELECT node, CAST(sum("rows") AS BIGINT) AS load, count(*) AS n_copies FROM repl GROUP BY node', "wide", more=f"{SHARDS}, {PLACED}, {REPL}"))
def node_load(spark, sf_dir):
    return placement.replicas(placement.place(shards_of(spark, sf_dir))).groupBy("node").agg(F.sum("rows").alias("load"), F.count("*").alias("n_copies"))


@query(sql('SELECT CAST(max(load) AS BIGINT) AS most, round(avg(load), 4) AS mean, round(max(load) / avg(load), 6) AS ratio FROM (SELECT sum("rows") AS load FROM repl GROUP BY node)', "wide", more=f"{SHARDS}, {PLACED}, {REPL}"))
def node_imbalance(spark, sf_dir):
    return placement.imbalance(placement.replicas(placement.place(shards_of(spark, sf_dir))))


FAIL = """live AS (SELECT node, row_number() OVER (ORDER BY coalesce(load, 0), node) - 1 AS turn FROM (SELECT range::INT AS node FROM range(40)) LEFT JOIN (SELECT node, sum("rows") AS load FROM repl GROUP BY node) USING (node) WHERE node <> 7),
    lost AS (SELECT *, row_number() OVER (ORDER BY "rows" DESC, shard) - 1 AS n FROM repl WHERE node = 7),
    opts AS (SELECT l.shard, l.replica, l."rows", live.node AS new_node, row_number() OVER (PARTITION BY l.shard, l.replica ORDER BY (turn - n + 39000) % 39) AS r FROM lost l, live WHERE NOT EXISTS (SELECT 1 FROM repl x WHERE x.shard = l.shard AND x.node = live.node))"""


@query(sql('SELECT shard, replica, "rows", new_node FROM opts WHERE r = 1', "wide", more=f"{SHARDS}, {PLACED}, {REPL}, {FAIL}"))
def failover_plan(spark, sf_dir):
    return placement.failover(placement.replicas(placement.place(shards_of(spark, sf_dir))), 7)


@query("SELECT (user_id % 40)::INT AS node, max(ts) AS last_seen FROM events GROUP BY ALL HAVING date_sub('hour', max(ts), TIMESTAMP '2024-01-31 00:00:00') >= 3")
def rebalance_due(spark, sf_dir):
    """Events stand in for heartbeats of forty nodes."""
    beats = table(spark, sf_dir, "events").select((F.col("user_id") % 40).cast("int").alias("node"), "ts")
    return placement.nodes_to_rebalance(beats, "2024-01-31 00:00:00", 3)


@query(sql("SELECT shard, version FROM (SELECT shard, max(version) AS version FROM man GROUP BY shard) WHERE version > 2", "wide", more=f"{SHARDS}, {MAN}"))
def catch_up_loads(spark, sf_dir):
    """A node that left when the second version was the newest."""
    manifest = manifest_of(spark, sf_dir)
    return placement.catch_up(manifest, manifest.where("version <= 2"))


@query("SELECT replica, version, (SELECT max(event_id) FROM events) - version AS behind FROM (SELECT (event_id % 3)::INT AS replica, max(event_id) AS version FROM events GROUP BY ALL)")
def replica_lag(spark, sf_dir):
    """Three metadata replicas that have applied every third write each."""
    return placement.metadata_lag(table(spark, sf_dir, "events").select((F.col("event_id") % 3).cast("int").alias("replica"), F.col("event_id").alias("version")))


@query("SELECT 1 AS replica, max(event_id) AS version, (arg_max(event_id, event_id) % 3)::INT AS copied_from FROM events WHERE event_id % 3 <> 1 HAVING max(event_id) IS NOT NULL")
def replica_replacement(spark, sf_dir):
    """The second of the three metadata replicas is dead."""
    writes = table(spark, sf_dir, "events").select((F.col("event_id") % 3).cast("int").alias("replica"), F.col("event_id").alias("version"))
    return placement.replace_replica(writes, 1)


@query(sql('SELECT shard, arg_min(node, (load, node)) AS node FROM repl JOIN (SELECT node, sum("rows") AS load FROM repl GROUP BY node) USING (node) GROUP BY shard', "wide", more=f"{SHARDS}, {PLACED}, {REPL}"))
def replica_least_load(spark, sf_dir):
    """The copy of each shard that a query reads when the choice looks at what the nodes hold."""
    return placement.least_loaded(placement.replicas(placement.place(shards_of(spark, sf_dir))))


@query(sql("SELECT 'cube_ad_day' AS view, max(ts) AS newest, date_sub('minute', max(ts), TIMESTAMP '2024-01-31 00:00:00') AS lag_minutes FROM typed", "typed"))
def freshness_lag(spark, sf_dir):
    at = typed(spark, sf_dir).agg(F.max("ts").alias("newest"))
    return at.select(F.lit("cube_ad_day").alias("view"), "newest", F.timestamp_diff("MINUTE", F.col("newest"), F.lit("2024-01-31 00:00:00").cast("timestamp_ntz")).alias("lag_minutes"))


#: Load scenarios (tables of the scenario / 10, rows of a shard at six hundred thousand lines).
SCENARIOS = {"A": (14, 500), "B": (19, 1425), "C": (7, 4525), "D": (43, 1625), "E": (10, 7330), "F": (44, 2645)}


@query(sql(" UNION ALL ".join(f"SELECT '{s}' AS scenario, i::INT AS shard, CAST(round({n} * f) AS BIGINT) AS shard_rows FROM scale, (SELECT unnest(range({t})) AS i)" for s, (t, n) in SCENARIOS.items()), more="scale AS (SELECT count(*) / 600000.0 AS f FROM lineitem)"))
def scenario_shards(spark, sf_dir):
    f = table(spark, sf_dir, "lineitem").agg((F.count("*") / F.lit(600000.0)).alias("f"))
    rows = spark.createDataFrame([(s, i, n) for s, (t, n) in SCENARIOS.items() for i in range(t)], "scenario string, shard int, n long")
    return rows.crossJoin(F.broadcast(f)).select("scenario", "shard", F.round(F.col("n") * F.col("f")).cast("long").alias("shard_rows"))
