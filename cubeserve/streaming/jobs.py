"""Streaming twins: arriving log files, deferred micro-batches, windows, exact stateful operators."""

import contextlib

from pyspark.sql import DataFrame, SparkSession, functions as F, types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..functions.expressions import micros
from ..operators.denorm import CLICK, typed_events
from ..plans.maintain import AdPipeline
from ..sources.tables import stream

DEDUP = T.StructType([T.StructField(c, k) for c, k in (("event_id", T.LongType()), ("user_id", T.LongType()), ("advertiser_id", T.IntegerType()), ("campaign_id", T.IntegerType()), ("us", T.LongType()))])
MATCH = T.StructType([T.StructField(c, k) for c, k in (("beacon_id", T.LongType()), ("impression_id", T.LongType()), ("user_id", T.LongType()), ("advertiser_id", T.IntegerType()), ("campaign_id", T.IntegerType()), ("beacon_us", T.LongType()), ("action_us", T.LongType()))])


def arriving(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """Typed events of a folder of log files, as they come; event time as a zone-bound column for watermarks."""
    return typed_events(stream(spark, folder, "events", files_per_trigger)).withColumn("at", F.col("ts").cast("timestamp"))


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 day") -> DataFrame:
    """Counts of each kind in tumbling windows; rows later than the watermark are not counted here (see `late_rows`)."""
    w = events.withWatermark("at", late).groupBy(F.window("at", width).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "7 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    w = events.withWatermark("at", late).groupBy(F.window("at", width, step).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.col("w.end").alias("end"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Visits of a user; in append mode one is given out, and leaves the state, once the watermark has passed its end."""
    w = events.withWatermark("at", late).groupBy("user_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("w.start").alias("begins"), "n")


def dedup_first_in_window(events: DataFrame, window: str = "3 days") -> DataFrame:
    """Built-in variant: the first click of a key within the watermark."""
    clicks = events.where(F.col("event_type") == CLICK)
    return clicks.withWatermark("at", window).dropDuplicatesWithinWatermark(["user_id", "advertiser_id"])


class DedupAny(StatefulProcessor):
    """De-duplication against the clicks of the key that came before, by the rule of `dedup_step`.

    State is the latest time of a key. Where the stream has a watermark, a timer drops it once no click that the
    watermark still lets through can lie within the window of it.
    """

    def __init__(self, window_us: int, evict: bool = True):
        self.window_us, self.evict = window_us, evict

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle, self.last = handle, handle.getValueState("last", "us long")

    def handleInputRows(self, key, rows, timers):
        import pandas as pd

        held = self.last.get()[0] if self.last.exists() else None
        before, out = None, []
        clicks = sorted((int(us), int(e), int(c)) for pdf in rows for us, e, c in zip(pdf["us"], pdf["event_id"], pdf["campaign_id"]))
        for us, event, campaign in clicks:
            if (before is None or us - before > self.window_us) and (held is None or abs(us - held) > self.window_us):
                out.append((event, key[0], key[1], campaign, us))
            before = us
        latest = max(x for x in (before, held) if x is not None)
        self.last.update((latest,))
        if self.evict:
            for timer in list(self.handle.listTimers()):
                self.handle.deleteTimer(timer[0] if isinstance(timer, tuple) else timer)
            self.handle.registerTimer((latest + self.window_us) // 1000 + 1)
        yield pd.DataFrame(out, columns=[f.name for f in DEDUP])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        import pandas as pd

        self.last.clear()
        yield pd.DataFrame([], columns=[f.name for f in DEDUP])

    def close(self) -> None:
        pass


class Reconcile(StatefulProcessor):
    """Newest-first matching by the rule of `reconcile_step`: state is the list of a key's open impressions, in order of time.

    A beacon takes the newest open impression before it, also if later ones have come already. Impressions older than
    the window stay as long as the watermark may let beacons through that reach them; a timer drops the rest.
    """

    def __init__(self, window_us: int, evict: bool = True):
        self.window_us, self.evict = window_us, evict

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle, self.open = handle, handle.getListState("open", "us long, event_id long, campaign int")

    def handleInputRows(self, key, rows, timers):
        import pandas as pd

        import bisect

        open_ = sorted(tuple(r) for r in self.open.get()) if self.open.exists() else []
        arrived = sorted((int(us), int(e), k == "view", int(c)) for pdf in rows for us, e, k, c in zip(pdf["us"], pdf["event_id"], pdf["event_type"], pdf["campaign_id"]))
        out = []
        for us, event, is_view, campaign in arrived:
            at = bisect.bisect_left(open_, (us, event))
            if is_view:
                open_.insert(at, (us, event, campaign))
            elif at:
                its, i, c = open_.pop(at - 1)  # the newest before; if it is too old, so are all others before
                if us - its <= self.window_us:
                    out.append((event, i, key[0], key[1], c, us, its))
        self._keep(open_, timers)
        yield pd.DataFrame(out, columns=[f.name for f in MATCH])

    def _keep(self, open_, timers):
        if self.evict:
            mark = timers.getCurrentWatermarkInMs() * 1000
            open_ = [r for r in open_ if r[0] + self.window_us >= mark]
        self.open.clear()
        if open_:
            self.open.put(open_)
            if self.evict:
                self.handle.registerTimer((open_[-1][0] + self.window_us) // 1000 + 1)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        import pandas as pd

        self._keep([tuple(r) for r in self.open.get()] if self.open.exists() else [], timerValues)
        yield pd.DataFrame([], columns=[f.name for f in MATCH])

    def close(self) -> None:
        pass


@contextlib.contextmanager
def rocksdb(spark: SparkSession):
    """Arbitrary stateful operators need the RocksDB state store; a session setting, put back afterwards."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


def stateful(events: DataFrame, kinds: list[str], processor: StatefulProcessor, schema: T.StructType, late: str | None = "7 days") -> DataFrame:
    """late: how far behind the newest event a row may come (older ones belong to `late_rows`); None: any, state is then kept for good."""
    rows = events.where(F.col("event_type").isin(*kinds))
    if late:
        rows = rows.withWatermark("at", late)
    rows = rows.select("event_id", "user_id", "advertiser_id", "campaign_id", "event_type", micros(F.col("ts")).alias("us"), *(["at"] if late else []))
    return rows.groupBy("user_id", "advertiser_id").transformWithStateInPandas(statefulProcessor=processor, outputStructType=schema, outputMode="Append", timeMode="EventTime" if late else "None")


def views_then_clicks(events: DataFrame, within: str = "1 day") -> DataFrame:
    """Stream-stream interval join: clicks with the views of the same user and advertiser in the time before."""
    views = events.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", "advertiser_id", F.col("at").alias("seen")).withWatermark("seen", "1 day")
    clicks = events.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("advertiser_id").alias("a"), F.col("at").alias("clicked")).withWatermark("clicked", "1 day")
    near = (F.col("seen") <= F.col("clicked")) & (F.col("seen") >= F.col("clicked") - F.expr(f"INTERVAL {within}"))
    return views.join(clicks, (F.col("user_id") == F.col("u")) & (F.col("advertiser_id") == F.col("a")) & near).select("view_id", "click_id")


def with_static(events: DataFrame, static: DataFrame, key: str, static_key: str) -> DataFrame:
    """Stream-static inner join: each micro-batch meets the table as it then is; no state."""
    return events.join(static, F.col(key) == F.col(static_key)).drop(static_key)


def maintain_views(events: DataFrame, pipeline: AdPipeline, checkpoint: str):
    """Publishes one iteration for each micro-batch; a replayed one finds its number in the manifest and does nothing."""
    write = events.drop("at").writeStream.foreachBatch(lambda batch, ident: pipeline.run_iteration(int(ident), batch) and None)
    return write.option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_to_memory(frame: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what has arrived and gives its rows (tests and small reports only)."""
    q = frame.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return frame.sparkSession.table(name)


def run_to_files(frame: DataFrame, folder: str, checkpoint: str) -> DataFrame:
    """Runs an appending stream over what has arrived; its rows go to files of the shared folder, none through the driver."""
    q = frame.writeStream.format("parquet").outputMode("append").option("path", folder).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(folder)


def late_rows(batch: DataFrame, watermark_us: int) -> DataFrame:
    """What a watermark would drop: kept in a side table for the next iteration, so no row is lost."""
    return batch.where(micros(F.col("ts")) < watermark_us)
