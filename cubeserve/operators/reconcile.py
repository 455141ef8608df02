"""Action reconciliation: a beacon takes a preceding, still unmatched impression of its user and advertiser."""

import datetime as dt

from pyspark.sql import DataFrame, Window, functions as F

from ..functions.expressions import cut, micros
from .dedup import KEYS, WEEK, _us

ACTION = "beacon_id long, impression_id long, user_id long, advertiser_id int, campaign_id int, beacon_ts timestamp_ntz, action_ts timestamp_ntz"


def _tagged(impressions: DataFrame, beacons: DataFrame, keys) -> DataFrame:
    pick = lambda df, b: df.select("event_id", "ts", *keys, "campaign_id", F.lit(b).alias("is_beacon"))
    return pick(impressions, False).unionByName(pick(beacons, True))


def reconcile_actions(impressions: DataFrame, beacons: DataFrame, keys=KEYS, window: dt.timedelta = WEEK, order: str = "recent", consume: bool = True) -> DataFrame:
    """beacon_id, impression_id, keys, campaign_id of the impression, beacon_ts, action_ts (the impression's time).

    order 'recent': the newest open impression (by nested levels, one shuffle for both window passes);
    'oldest': the oldest open one that is not expired (a sequential fold). consume=False: an impression may serve
    any number of beacons, each takes the newest one before it.
    """
    rows = _tagged(impressions, beacons, keys)
    if not consume:
        return _latest(rows, keys, _us(window))
    if order == "recent":
        return _nested(rows, keys, _us(window))
    if order == "oldest":
        return _queued(rows, keys, _us(window))
    raise ValueError("order is 'recent' or 'oldest'")


def _nested(rows: DataFrame, keys, window: int) -> DataFrame:
    """Impressions open a level, beacons close the one they stand on; a beacon's partner precedes it on its level.

    If that partner is too old, so are all older ones, so the look-back bound may be tested afterwards.
    """
    time = Window.partitionBy(*keys).orderBy("ts", "event_id")
    height = F.sum(F.when(F.col("is_beacon"), -1).otherwise(1)).over(time.rowsBetween(Window.unboundedPreceding, 0))
    level = height + F.col("is_beacon").cast("int")
    on_level = Window.partitionBy(*keys, "level").orderBy("ts", "event_id")
    before = F.lag(F.struct("event_id", "ts", "campaign_id", "is_beacon")).over(on_level)
    met = rows.withColumn("level", level).withColumn("before", before).where("is_beacon")
    return _actions(met.where(F.col("before").isNotNull() & ~F.col("before.is_beacon")), keys, window)


def _latest(rows: DataFrame, keys, window: int) -> DataFrame:
    time = Window.partitionBy(*keys).orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(~F.col("is_beacon"), F.struct("event_id", "ts", "campaign_id")), ignorenulls=True).over(time)
    return _actions(rows.withColumn("before", last).where("is_beacon and before is not null"), keys, window)


def _actions(met: DataFrame, keys, window: int) -> DataFrame:
    near = met.where(micros(F.col("ts")) - micros(F.col("before.ts")) <= window)
    return near.select(F.col("event_id").alias("beacon_id"), F.col("before.event_id").alias("impression_id"), *keys, F.col("before.campaign_id").alias("campaign_id"), F.col("ts").alias("beacon_ts"), F.col("before.ts").alias("action_ts"))


def _queued(rows: DataFrame, keys, window: int) -> DataFrame:
    """First in, first out, with expiry: streams over a sorted partition and holds one key's open impressions only."""

    def fold(batches):
        from collections import deque

        import pandas as pd

        key, open_ = None, deque()
        for batch in batches:
            out = []
            for k, event, ts, us, campaign, is_beacon in zip(zip(*(batch[c] for c in keys)), batch["event_id"], batch["ts"], batch["_us"], batch["campaign_id"], batch["is_beacon"]):
                if k != key:
                    key = k
                    open_.clear()
                while open_ and us - open_[0][2] > window:
                    open_.popleft()
                if not is_beacon:
                    open_.append((event, ts, us, campaign))
                elif open_:
                    i, its, _, c = open_.popleft()
                    out.append((event, i, *k, c, ts, its))
            yield pd.DataFrame(out, columns=["beacon_id", "impression_id", *keys, "campaign_id", "beacon_ts", "action_ts"])

    kinds = dict(rows.dtypes)
    schema = ", ".join(["beacon_id long", "impression_id long", *(f"{k} {kinds[k]}" for k in keys), f"campaign_id {kinds['campaign_id']}", "beacon_ts timestamp_ntz", "action_ts timestamp_ntz"])
    return rows.withColumn("_us", micros(F.col("ts"))).repartition(*keys).sortWithinPartitions(*keys, "ts", "event_id").mapInPandas(fold, schema)


def reconcile_bruteforce(impressions, beacons, window_us: int) -> list[tuple]:
    """Newest-first matching on plain rows (event_id, us, key), one at a time: what tests hold the windows against."""
    taken, out = set(), []
    for b in sorted(beacons, key=lambda r: (r[1], r[0])):
        best = max((i for i in impressions if i[2] == b[2] and (i[1], i[0]) < (b[1], b[0]) and i[0] not in taken and b[1] - i[1] <= window_us), key=lambda r: (r[1], r[0]), default=None)
        if best:
            taken.add(best[0])
            out.append((b[0], best[0]))
    return sorted(out)


def reconcile_step(impressions: DataFrame, beacons: DataFrame, history: DataFrame | None, keys=KEYS, window: dt.timedelta = WEEK, late: dt.timedelta = dt.timedelta(0)):
    """(actions of the batch, new history of open impressions younger than the window and the lateness that beacons may have)."""
    known = impressions if history is None else impressions.select(*history.columns).unionByName(history)
    actions = reconcile_actions(known, beacons, keys, window)
    now = known.select("ts").union(beacons.select("ts")).agg(F.max("ts").alias("now"))
    open_ = known.join(actions.select(F.col("impression_id").alias("event_id")), "event_id", "left_anti")
    return actions, open_.crossJoin(F.broadcast(now)).where(micros(F.col("now")) - micros(F.col("ts")) <= _us(window + late)).select(*known.columns)


def attribute_action_time(actions: DataFrame, grain: str = "day") -> DataFrame:
    """Adds the bucket that an action falls into by its impression's time, and that of its beacon."""
    return actions.withColumn("touched_bucket", cut(F.col("action_ts"), grain)).withColumn("beacon_bucket", cut(F.col("beacon_ts"), grain))
