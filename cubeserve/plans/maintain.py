"""Deferred, versioned maintenance of views."""

import datetime as dt

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..operators import cubes
from ..operators.cubes import CubeDef, build_cube, rollup_from
from ..operators.dedup import dedup_step
from ..operators.denorm import BEACON, CLICK, IMPRESSION, ad_wide, of_kind
from ..operators.reconcile import reconcile_step
from ..sources import files
from .catalog import Catalog

AD_DAY = CubeDef("cube_ad_day", ("advertiser_id", "campaign_id"), cubes.ADS, "day", "ts", "day")


def touched_buckets(delta: DataFrame, cube: CubeDef) -> DataFrame:
    """Buckets that a delta cube falls into: as many as time shards, whatever the data."""
    return delta.select(Catalog.bucket(cube).alias("bucket")).distinct()


def apply_delta(catalog: Catalog, cube: CubeDef, delta: DataFrame, state: dict | None = None) -> list[str]:
    """Merges a delta cube into the shards it touches and publishes them as a new version; untouched shards are skipped.

    state: what the new manifest carries; with it there is a new manifest even if no shard is touched.
    """
    touched = sorted(r.bucket for r in touched_buckets(delta, cube).collect())
    if not touched:
        if state is not None:
            catalog.record(cube.name, state)
        return []
    rows = delta
    held = [s for b, s in catalog.manifest(cube.name).items() if b in touched]
    if held:
        old = catalog.spark.read.schema(catalog.schema(cube.name)).parquet(*[f"{catalog.root}/{cube.name}/v={s.version}/bucket={s.bucket}" for s in held])
        rows = rollup_from(delta.unionByName(old.select(*delta.columns)), cube)
    catalog.publish(cube, rows, touched, state=state)
    return touched


class AdPipeline:
    """Iterations over arriving events: de-duplication and reconciliation with their histories, then the delta cube.

    Nothing is kept in the object: histories and the ids of finished iterations are read from the newest manifest, and
    the manifest of an iteration commits its shards, its histories and its id at once. Whatever breaks off before that
    leaves folders that no manifest knows; a rerun, a replay or another controller starts from the last commit.
    """

    def __init__(self, catalog: Catalog, cube: CubeDef = AD_DAY, late: dt.timedelta = dt.timedelta(0)):
        self.catalog, self.cube, self.late = catalog, cube, late

    def finished(self, ident) -> bool:
        done = self.catalog.state(self.cube.name).get("done", {"upto": 0, "more": []})
        return ident in done["more"] or isinstance(ident, int) and ident < done["upto"]

    def run_iteration(self, ident, typed: DataFrame) -> list[str]:
        """Idempotent by its id: a finished iteration is not run again; an unfinished one is rolled forward by rerunning it."""
        catalog, name = self.catalog, self.cube.name
        catalog.refresh()
        if self.finished(ident):
            return []
        kept, clicks = dedup_step(of_kind(typed, CLICK), catalog.held(name, "clicks"), late=self.late)
        actions, impressions = reconcile_step(of_kind(typed, IMPRESSION), of_kind(typed, BEACON), catalog.held(name, "impressions"), late=self.late)
        # written first, in folders of their own: the next iteration must not recompute this one
        folders = {what: catalog.hold(name, df, what) for what, df in (("clicks", clicks), ("impressions", impressions), ("delta", build_cube(ad_wide(kept, typed, actions), self.cube)))}
        delta = catalog.folder(name, folders.pop("delta"))
        return apply_delta(catalog, self.cube, delta, {"done": finish(catalog.state(name).get("done"), ident), "folders": folders})


def rebuild(catalog: Catalog, cube: CubeDef, wide: DataFrame) -> None:
    """The rejected alternative: the whole view computed again from all rows and published, whatever has changed."""
    catalog.publish(cube, build_cube(wide, cube))


def eager(catalog: Catalog, arrivals: list[tuple[object, DataFrame]], cube: CubeDef = AD_DAY) -> int:
    """The rejected alternative: an iteration for every arrival (id, rows) at once; gives the rows written in all of them."""
    pipeline, written = AdPipeline(catalog, cube), 0
    for ident, rows in arrivals:
        touched = pipeline.run_iteration(ident, rows)
        shards = catalog.manifest(cube.name)
        written += sum(shards[b].rows for b in touched)
    return written


def finish(done: dict | None, ident) -> dict:
    """Adds an id to the finished ones; consecutive numbers from 0 are kept as their end, so that numbered batches take no room."""
    upto, more = (done["upto"], list(done["more"])) if done else (0, [])
    more.append(ident)
    while upto in more:
        more.remove(upto)
        upto += 1
    return {"upto": upto, "more": more}


def due_jobs(schedule: DataFrame, now: str) -> DataFrame:
    """Jobs (job, every_days, last_run) whose least frequency has come."""
    return schedule.where(F.datediff(F.lit(now).cast("date"), "last_run") >= F.col("every_days")).select("job", F.date_add("last_run", F.col("every_days")).alias("due"))


def versions_to_drop(manifest: DataFrame, keep: int = 2) -> DataFrame:
    """Versions of a shard older than the newest `keep`."""
    newest = Window.partitionBy("shard").orderBy(F.desc("version"))
    return manifest.withColumn("place", F.dense_rank().over(newest)).where(F.col("place") > keep).select("shard", "version")


def missing_outputs(expected: DataFrame, written: DataFrame) -> DataFrame:
    """What an interrupted iteration still has to make."""
    return expected.join(written, expected.columns, "left_anti")


def upsert(view: DataFrame, delta: DataFrame, cube: CubeDef) -> DataFrame:
    """The rejected alternative: record by record, as a full outer join of the view with the delta."""
    keys = [*(["period"] if cube.grain else []), *cube.dims]
    merged = view.alias("o").join(delta.alias("d"), keys, "full")
    return merged.select(*keys, *[(F.coalesce(F.col(f"o.{m.name}"), F.lit(0)) + F.coalesce(F.col(f"d.{m.name}"), F.lit(0))).alias(m.name) for m in cube.measures])
