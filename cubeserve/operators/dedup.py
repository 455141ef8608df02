"""Click de-duplication: one click of a user on an ad within a look-back window."""

import datetime as dt

from pyspark.sql import DataFrame, Window, functions as F

from ..functions.expressions import micros

KEYS = ("user_id", "advertiser_id")
WEEK = dt.timedelta(days=7)


def _order(keys):
    return Window.partitionBy(*keys).orderBy("ts", "event_id")


def _us(window: dt.timedelta) -> int:
    return window // dt.timedelta(microseconds=1)


def dedup_clicks(clicks: DataFrame, keys=KEYS, window: dt.timedelta | None = WEEK, anchor: str = "any") -> DataFrame:
    """All clicks with is_dup.

    anchor 'any': another click of the key at most `window` before (the edge counts) makes a duplicate.
    anchor 'kept': only a click that was itself kept does. window None: all but the first click ever are duplicates.
    """
    if window is None:
        return clicks.withColumn("is_dup", F.row_number().over(_order(keys)) > 1)
    if anchor == "any":
        gap = micros(F.col("ts")) - micros(F.lag("ts").over(_order(keys)))
        return clicks.withColumn("is_dup", F.coalesce(gap <= _us(window), F.lit(False)))
    if anchor != "kept":
        raise ValueError("anchor is 'any' or 'kept'")
    return _fold_kept(clicks, keys, _us(window))


def kept_clicks(clicks: DataFrame, keys=KEYS, window: dt.timedelta = WEEK) -> DataFrame:
    """The clicks that `dedup_clicks` with anchor 'any' keeps, whatever share of the rows one key holds.

    Of a key's clicks in one bucket of the window's length only the first can be kept, so buckets are collapsed before
    the shuffle; what meets in one place is a key's buckets, not its clicks.
    """
    us = micros(F.col("ts"))
    bucket = F.floor(us / F.lit(_us(window) + 1)).alias("_bucket")
    first = F.min(F.struct("ts", "event_id", F.struct(*clicks.columns).alias("row"))).alias("first")
    small = clicks.groupBy(*keys, bucket).agg(first, F.max("ts").alias("_last"))
    before = F.lag("_last").over(Window.partitionBy(*keys).orderBy("_bucket"))
    gap = micros(F.col("first.ts")) - micros(F.col("_before"))
    return small.withColumn("_before", before).where(F.col("_before").isNull() | (gap > _us(window))).select("first.row.*")


def _fold_kept(clicks: DataFrame, keys, window: int) -> DataFrame:
    """Sequential by nature: a sorted partition is folded in one pass, whatever the size of a key's group."""
    columns = clicks.columns
    schema = clicks.withColumn("is_dup", F.lit(False)).schema

    def fold(batches):
        import numpy as np

        key, last = None, None
        for batch in batches:
            if not len(batch):
                continue
            at = batch["_us"].to_numpy()
            dup = np.ones(len(at), dtype=bool)
            owners = batch[list(keys)]
            edges = np.append(np.flatnonzero((owners != owners.shift()).any(axis=1)), len(at))  # the first row differs from what is missing before it
            for lo, hi in zip(edges[:-1], edges[1:]):
                if (now := tuple(owners.iloc[lo])) != key:
                    key, last = now, None
                while lo < hi:  # from one kept click to the next, over all duplicates between
                    if last is not None:
                        lo += np.searchsorted(at[lo:hi], last + window, side="right")
                        if lo == hi:
                            break
                    dup[lo], last = False, at[lo]
            out = batch[columns].copy()
            out["is_dup"] = dup
            yield out

    ordered = clicks.withColumn("_us", micros(F.col("ts"))).repartition(*keys).sortWithinPartitions(*keys, "ts", "event_id")
    return ordered.mapInPandas(fold, schema)


def history_of(clicks: DataFrame, keys=KEYS, as_of=None, window: dt.timedelta = WEEK) -> DataFrame:
    """The auxiliary user table: last click of each key, and how many; keys older than the window are evicted."""
    out = clicks.groupBy(*keys).agg(F.max("ts").alias("last_ts"), F.max_by("event_id", F.struct("ts", "event_id")).alias("last_event_id"), F.count("*").alias("n_clicks"))
    if as_of is None:
        return out
    return out.where(micros(F.lit(as_of).cast("timestamp_ntz")) - micros(F.col("last_ts")) <= _us(window))


def dedup_step(batch: DataFrame, history: DataFrame | None, keys=KEYS, window: dt.timedelta = WEEK, late: dt.timedelta = dt.timedelta(0)):
    """(kept clicks of the batch, new history). The history holds the last click of each key inside the window.

    Only the batch and the history are read; history rows enter the window function as sentinels. A click is a
    duplicate if one of its batch lies at most `window` before it, or the last of earlier batches at most `window`
    before or after it (it arrived late then); the history never moves backwards. late: how far behind the newest click
    one may come and still meet the history.
    """
    new = batch.select("event_id", "ts", *keys, F.lit(False).alias("old"), F.struct(*batch.columns).alias("row"))
    both = new
    if history is not None:
        both = new.unionByName(history.select(F.col("last_event_id").alias("event_id"), F.col("last_ts").alias("ts"), *keys, F.lit(True).alias("old")), allowMissingColumns=True)
    of_key, so_far = Window.partitionBy(*keys), _order(keys).rowsBetween(Window.unboundedPreceding, -1)
    us = micros(F.col("ts"))
    before = micros(F.last(F.when(~F.col("old"), F.col("ts")), ignorenulls=True).over(so_far))
    last = micros(F.max(F.when(F.col("old"), F.col("ts"))).over(of_key))
    near = F.coalesce(us - before <= _us(window), F.lit(False)) | F.coalesce(F.abs(us - last) <= _us(window), F.lit(False))
    kept = both.withColumn("is_dup", near).where(~F.col("old") & ~F.col("is_dup")).select("row.*")
    latest = both.agg(F.max("ts").alias("now"))
    state = both.groupBy(*keys).agg(F.max("ts").alias("last_ts"), F.max_by("event_id", F.struct("ts", "event_id")).alias("last_event_id"))
    return kept, state.crossJoin(F.broadcast(latest)).where(micros(F.col("now")) - micros(F.col("last_ts")) <= _us(window + late)).drop("now")
