"""Cleaning, denormalising, de-duplication, reconciliation."""

import datetime as dt

from pyspark.sql import functions as F

from ..functions.expressions import cut
from ..operators import dedup, denorm, reconcile
from ..sources.tables import table
from .base import query, sql

DAY = dt.timedelta(days=1)
CLICK = ("event_id", "user_id", "advertiser_id", "campaign_id", "ts")


def typed(spark, sf_dir):
    return denorm.typed_events(table(spark, sf_dir, "events"))


def facts(spark, sf_dir):
    """(impressions, clicks, beacons)"""
    t = typed(spark, sf_dir)
    return tuple(denorm.of_kind(t, k) for k in (denorm.IMPRESSION, denorm.CLICK, denorm.BEACON))


def ads(spark, sf_dir):
    t = typed(spark, sf_dir)
    impressions, clicks, beacons = facts(spark, sf_dir)
    return denorm.ad_wide(dedup.kept_clicks(clicks), t, reconcile.reconcile_actions(impressions, beacons))


@query(sql("SELECT event_id, ts, user_id, event_type, value, k, campaign_id, advertiser_id, day FROM typed", "typed"))
def typed_events(spark, sf_dir):
    return typed(spark, sf_dir)


@query(sql("SELECT s_region, c_region, p_type, l_returnflag, count(*) AS n_lines, CAST(sum(qty) AS BIGINT) AS qty, CAST(sum(gross_cents) AS BIGINT) AS gross_cents FROM wide GROUP BY ALL", "wide"))
def sales_wide_rollup(spark, sf_dir):
    return denorm.sales_wide(spark, sf_dir).groupBy("s_region", "c_region", "p_type", "l_returnflag").agg(F.count("*").alias("n_lines"), F.sum("qty").alias("qty"), F.sum("gross_cents").alias("gross_cents"))


def _any(days, key):
    return f"SELECT event_id, user_id, advertiser_id, campaign_id, ts FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id, {key} ORDER BY ts, event_id) AS before FROM typed WHERE event_type = 'click') WHERE before IS NULL OR ts - before > INTERVAL {days} DAY"


def _kept(spark, sf_dir, **how):
    if how.get("window") and how.get("anchor", "any") == "any":
        return dedup.kept_clicks(facts(spark, sf_dir)[1], how.get("keys", dedup.KEYS), how["window"]).select(*CLICK)
    return dedup.dedup_clicks(facts(spark, sf_dir)[1], **how).where("not is_dup").select(*CLICK)


@query(sql(_any(3, "advertiser_id"), "typed"))
def dedup_any_w3(spark, sf_dir):
    return _kept(spark, sf_dir, window=3 * DAY)


@query(sql(_any(7, "advertiser_id"), "typed"))
def dedup_any_w7(spark, sf_dir):
    return _kept(spark, sf_dir, window=7 * DAY)


@query(sql(_any(3, "campaign_id"), "typed"))
def dedup_any_campaign(spark, sf_dir):
    return _kept(spark, sf_dir, keys=("user_id", "campaign_id"), window=3 * DAY)


@query(sql("SELECT event_id, user_id, advertiser_id, campaign_id, ts FROM (SELECT *, row_number() OVER (PARTITION BY user_id, advertiser_id ORDER BY ts, event_id) AS r FROM typed WHERE event_type = 'click') WHERE r = 1", "typed"))
def dedup_first_ever(spark, sf_dir):
    return _kept(spark, sf_dir, window=None)


def _walk(days):
    """Kept clicks, each the first one more than the window after the last kept; equal times go by id."""
    return sql(
        "SELECT event_id, user_id, advertiser_id, campaign_id, ts FROM walk",
        "typed",
        more=f"""RECURSIVE clicks AS (SELECT *, row_number() OVER (PARTITION BY user_id, advertiser_id ORDER BY ts, event_id) AS n FROM typed WHERE event_type = 'click'),
        walk AS (SELECT * FROM clicks WHERE n = 1
        UNION ALL SELECT c.* FROM (SELECT w.user_id, w.advertiser_id, min(c.n) AS n FROM walk w JOIN clicks c ON c.user_id = w.user_id AND c.advertiser_id = w.advertiser_id AND c.ts - w.ts > INTERVAL {days} DAY GROUP BY ALL) x JOIN clicks c USING (user_id, advertiser_id, n))""",
    )


@query(_walk(3))
def dedup_kept_w3(spark, sf_dir):
    return _kept(spark, sf_dir, window=3 * DAY, anchor="kept")


@query(_walk(7))
def dedup_kept_w7(spark, sf_dir):
    return _kept(spark, sf_dir, window=7 * DAY, anchor="kept")


@query(sql(_any(7, "advertiser_id"), "typed"))
def dedup_incremental(spark, sf_dir):
    """Three batches of ten days, each seeing only its own clicks and the history left by the one before."""
    clicks, out, history = facts(spark, sf_dir)[1], None, None
    for lo, hi in (("2024-01-01", "2024-01-11"), ("2024-01-11", "2024-01-21"), ("2024-01-21", "2100-01-01")):
        batch = clicks.where((F.col("ts") >= F.lit(lo).cast("timestamp_ntz")) & (F.col("ts") < F.lit(hi).cast("timestamp_ntz")))
        kept, history = dedup.dedup_step(batch, history)
        out = kept if out is None else out.unionByName(kept)
    return out.select(*CLICK)


ACTION = ("beacon_id", "impression_id", "user_id", "advertiser_id", "campaign_id", "beacon_ts", "action_ts")


@query(sql("SELECT * FROM actions", "actions"))
def reconcile_recent_w7(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    return reconcile.reconcile_actions(impressions, beacons).select(*ACTION)


@query(sql("SELECT * FROM actions", "actions").replace("INTERVAL 7 DAY", "INTERVAL 1 DAY"))
def reconcile_recent_w1(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    return reconcile.reconcile_actions(impressions, beacons, window=DAY).select(*ACTION)


@query()
def reconcile_oldest_w7(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    return reconcile.reconcile_actions(impressions, beacons, order="oldest").select(*ACTION)


@query(sql("""SELECT event_id AS beacon_id, i_id AS impression_id, user_id, advertiser_id, i_campaign AS campaign_id, ts AS beacon_ts, i_ts AS action_ts FROM (
    SELECT t.*, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER q AS i_id, last_value(CASE WHEN event_type = 'view' THEN ts END IGNORE NULLS) OVER q AS i_ts,
    last_value(CASE WHEN event_type = 'view' THEN campaign_id END IGNORE NULLS) OVER q AS i_campaign FROM typed t WHERE event_type IN ('view', 'purchase')
    WINDOW q AS (PARTITION BY user_id, advertiser_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) WHERE event_type = 'purchase' AND ts - i_ts <= INTERVAL 7 DAY""", "typed"))
def reconcile_nonconsuming(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    return reconcile.reconcile_actions(impressions, beacons, consume=False).select(*ACTION)


@query(sql("SELECT * FROM actions", "actions"))
def reconcile_incremental(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    out, history = None, None
    for lo, hi in (("2024-01-01", "2024-01-11"), ("2024-01-11", "2024-01-21"), ("2024-01-21", "2100-01-01")):
        span = (F.col("ts") >= F.lit(lo).cast("timestamp_ntz")) & (F.col("ts") < F.lit(hi).cast("timestamp_ntz"))
        actions, history = reconcile.reconcile_step(impressions.where(span), beacons.where(span), history)
        out = actions if out is None else out.unionByName(actions)
    return out.select(*ACTION)


@query(sql("SELECT CAST(action_ts AS DATE) AS touched_bucket, CAST(beacon_ts AS DATE) AS beacon_bucket, count(*) AS n_actions, CAST(sum((CAST(action_ts AS DATE) < CAST(beacon_ts AS DATE))::INT) AS BIGINT) AS n_late FROM actions GROUP BY ALL", "actions"))
def late_action_buckets(spark, sf_dir):
    impressions, _, beacons = facts(spark, sf_dir)
    late = reconcile.attribute_action_time(reconcile.reconcile_actions(impressions, beacons))
    return late.groupBy("touched_bucket", "beacon_bucket").agg(F.count("*").alias("n_actions"), F.sum((F.col("touched_bucket") < F.col("beacon_bucket")).cast("long")).alias("n_late"))


@query(sql("SELECT user_id, advertiser_id, max(ts) AS last_ts, arg_max(event_id, (ts, event_id)) AS last_event_id, count(*) AS n_clicks FROM typed WHERE event_type = 'click' GROUP BY ALL HAVING TIMESTAMP '2024-01-31 00:00:00' - max(ts) <= INTERVAL 7 DAY", "typed"))
def user_history(spark, sf_dir):
    return dedup.history_of(facts(spark, sf_dir)[1], as_of="2024-01-31 00:00:00")


@query(sql("SELECT day, advertiser_id, campaign_id, CAST(sum(impressions) AS BIGINT) AS impressions, CAST(sum(clicks) AS BIGINT) AS clicks, CAST(sum(clicks_dedup) AS BIGINT) AS clicks_dedup, CAST(sum(actions) AS BIGINT) AS actions, CAST(sum(value_cents) AS BIGINT) AS value_cents FROM ads GROUP BY ALL", "ads"))
def ad_wide_daily(spark, sf_dir):
    return ads(spark, sf_dir).groupBy("day", "advertiser_id", "campaign_id").agg(*[F.sum(c).alias(c) for c in ("impressions", "clicks", "clicks_dedup", "actions", "value_cents")])
