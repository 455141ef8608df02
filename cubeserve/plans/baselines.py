"""Measures that need a running session, and the baselines that are only timed."""

import time
import uuid

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..operators.cubes import CubeDef, build_cube, view
from ..queries.maintaining import SCENARIOS
from ..sources import files
from .spec import aggregate, finish


class Meter:
    """Wall milliseconds of an action and the executors' run milliseconds of its tasks (from Spark's own status store)."""

    def __init__(self, spark: SparkSession):
        self.spark = spark

    def _busy(self) -> int:
        store = self.spark.sparkContext._jsc.sc().statusStore()
        return sum(e.totalDuration() for e in self.spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(store.executorList(False)))

    def run(self, make) -> tuple[float, float]:
        self.spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        busy, began = self._busy(), time.perf_counter()
        make().collect()
        wall = (time.perf_counter() - began) * 1000
        self.spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        return wall, float(self._busy() - busy)


def scenario_frame(wide: DataFrame, scenario: str, scale: float) -> DataFrame:
    """The rows of a scenario with their shard number: wide rows in time order, cut into equal shards."""
    shards, rows = SCENARIOS[scenario]
    n = max(1, round(rows * scale))
    order = Window.orderBy("ship_ts", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    numbered = wide.withColumn("n", F.row_number().over(order) - 1).where(F.col("n") < shards * n)
    return numbered.withColumn("shard", F.floor(F.col("n") / n).cast("int")).drop("n")


def load_scenario(spark: SparkSession, cube: DataFrame, one_node: bool) -> float:
    """Seconds to bulk-load a scenario's shards, in parallel or (predecessor) through one node."""
    path = f"{files.shared_folder(spark)}/load-{uuid.uuid4().hex}"
    began = time.perf_counter()
    (cube.coalesce(1) if one_node else cube.repartition("shard")).sortWithinPartitions("shard", "period").write.partitionBy("shard").parquet(path)
    seconds = time.perf_counter() - began
    files.drop(spark, path)
    return seconds


def load_scenarios(spark: SparkSession, wide: DataFrame, repeats: int = 3) -> dict[str, tuple[float, float]]:
    """Scenario -> mean seconds over repeats (three days), parallel and by one node."""
    scale = wide.count() / 600_000
    out = {}
    definition = view("cube_supply")
    for s in SCENARIOS:
        rows = scenario_frame(wide, s, scale)
        per_shard = CubeDef("load", (*definition.dims, "shard"), definition.measures, "month")
        cube = build_cube(rows, per_shard).persist()
        cube.count()
        out[s] = tuple(sum(load_scenario(spark, cube, one) for _ in range(repeats)) / repeats for one in (False, True))
        cube.unpersist()
    return out


def shared_storage_answer(spec, catalog, view) -> DataFrame:
    """Baseline of the predecessor: all shards of a query lie on one shared store and go through one reader."""
    return aggregate(catalog.read(view.name, catalog.manifest_ids(view.name)[-1], spec.lo, spec.hi).coalesce(1), spec, "period")


def sharded_answer(spec, catalog, view) -> DataFrame:
    """The engine's way without its shortcut for few rows: every shard by a task of its own, then one final aggregation."""
    rows = catalog.read(view.name, catalog.manifest_ids(view.name)[-1], spec.lo, spec.hi)
    shards = len(catalog.shards_in(view.name, None, spec.lo, spec.hi))
    return finish(aggregate(rows.repartition(max(1, shards)), spec, "period", final=False), spec)


def measured(spark: SparkSession, runs: list) -> DataFrame:
    """template_id, route, value (milliseconds) of each run, as often as the trace holds the template."""
    df = spark.createDataFrame([(t, r, float(ms), int(n)) for t, r, ms, n in runs if n], "template_id string, route string, value double, n long")
    return df.select("template_id", "route", "value", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("run"))


def cache_hot(catalog, names: list[str], budget_bytes: int) -> list[str]:
    """Keeps the smallest of the given views in executor memory while a budget lasts; gives those kept."""
    kept, used = [], 0
    for size, n in sorted((catalog.bytes(n), n) for n in names):
        if used + size > budget_bytes:
            break
        catalog.warm(n)
        kept.append(n)
        used += size
    return kept
