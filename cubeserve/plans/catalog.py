"""Views on storage: immutable shard versions and manifests; a renamed manifest is the only commit.

<root>/<view>/v=<n>/bucket=<b>/*.parquet, <root>/<view>/manifest-<n>.json. A manifest lists for every bucket the
version that backs it, with its rows, and carries what its writer must find again after a crash (`state`: finished
iterations, folders of histories). So one rename commits shards and state together. Readers pin a manifest, so a
stale one still reads its own version; the two newest versions of a bucket are kept.
"""

import json
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.expressions import cut
from ..operators.cubes import CubeDef, build_cube
from ..sources import files

KEEP = 2
#: Up to so many rows are read by one task, which saves the exchange; more are read in parallel.
LOCAL_ROWS = 1_000_000


@dataclass(frozen=True)
class Shard:
    bucket: str
    version: int
    rows: int


class Catalog:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self.defs: dict[str, CubeDef] = {}
        self.hot: dict[str, DataFrame] = {}  # newest versions held in executor memory
        self._mapped: dict = {}  # manifests as this client has them, and frames on pinned shards

    def refresh(self) -> None:
        """Forgets cached mappings; until then a client may answer from the version before, which is still kept."""
        self._mapped.clear()

    def _dir(self, name: str) -> str:
        return f"{self.root}/{name}"

    def manifest_ids(self, name: str) -> list[int]:
        if ("ids", name) not in self._mapped:
            self._mapped["ids", name] = self._list(name)
        return self._mapped["ids", name]

    def _list(self, name: str) -> list[int]:
        return sorted(int(n[9:-5]) for n in files.names(self.spark, self._dir(name)) if n.startswith("manifest-") and n.endswith(".json"))

    def manifest(self, name: str, ident: int | None = None) -> dict[str, Shard]:
        ids = self.manifest_ids(name)
        if not ids:
            return {}
        ident = ids[-1] if ident is None else ident
        return self._parsed(name, ident)[0]

    def _parsed(self, name: str, ident: int):
        if (name, ident) not in self._mapped:
            told = json.loads(files.get(self.spark, f"{self._dir(name)}/manifest-{ident}.json"))
            self._mapped[name, ident] = {b: Shard(b, v, n) for b, v, n in told["shards"]}, told["state"]
        return self._mapped[name, ident]

    def state(self, name: str) -> dict:
        """What the newest manifest on storage carries for its writer; empty before the first."""
        ids = self._list(name)
        return self._parsed(name, ids[-1])[1] if ids else {}

    def _commit(self, name: str, ident: int, shards: list[Shard], state: dict, keep: int = KEEP) -> int:
        told = {"shards": [[s.bucket, s.version, s.rows] for s in shards], "state": state}
        if not files.put(self.spark, f"{self._dir(name)}/manifest-{ident}.json", json.dumps(told)):
            raise RuntimeError(f"{name}: manifest {ident} is already there; only one controller writes")
        self.refresh()
        self.cool(name)
        self._forget(name, keep)
        self.refresh()
        return ident

    def record(self, name: str, state: dict, without: Callable[[Shard], bool] = lambda s: False) -> int:
        """A new manifest on the same shard versions, but for those to leave out."""
        self.refresh()
        return self._commit(name, (self.manifest_ids(name) or [0])[-1] + 1, [s for s in self.manifest(name).values() if not without(s)], state)

    def publish(self, cube: CubeDef, rows: DataFrame, replace: list[str] | None = None, keep: int = KEEP, state: dict | None = None) -> int:
        """Writes the touched buckets as a new version, then switches to it; returns the manifest's number.

        replace: buckets that the rows stand for, even if none is left in one (None: all of the view).
        state: what the manifest carries for its writer (None: as before).
        """
        self.defs[cube.name] = cube
        self.refresh()
        state = self.state(cube.name) if state is None else state
        old = self.manifest(cube.name)
        ident = (self.manifest_ids(cube.name) or [0])[-1] + 1
        path = f"{self._dir(cube.name)}/v={ident}"
        # a bucket goes to one task, unless it is large: adaptive execution splits it then
        keyed = rows.withColumn("bucket", self.bucket(cube))
        keyed.hint("rebalance", F.col("bucket")).sortWithinPartitions(*(["period"] if cube.grain else []), *cube.dims).write.mode("overwrite").option("parquet.block.size", 8 << 20).partitionBy("bucket").parquet(path)
        written = {r.bucket: r.n for r in self.spark.read.schema(keyed.schema).parquet(path).groupBy("bucket").agg(F.count("*").alias("n")).collect()}
        now = {} if replace is None else {b: s for b, s in old.items() if b not in replace}
        now |= {b: Shard(b, ident, n) for b, n in written.items()}
        return self._commit(cube.name, ident, list(now.values()), state, keep)

    @staticmethod
    def bucket(cube: CubeDef):
        if not cube.grain:
            return F.lit("all")
        return F.date_format(cut(F.col("period"), cube.shard), {"day": "yyyy-MM-dd", "month": "yyyy-MM", "year": "yyyy"}[cube.shard])

    def _forget(self, name: str, keep: int) -> None:
        """Drops versions that none of the newest `keep` manifests uses."""
        ids = self.manifest_ids(name)
        used = {s.version for i in ids[-keep:] for s in self.manifest(name, i).values()} | {ids[-1]}
        for i in ids[:-keep]:
            files.drop(self.spark, f"{self._dir(name)}/manifest-{i}.json")
        for n in files.names(self.spark, self._dir(name)):
            if n.startswith("v=") and int(n[2:]) not in used:
                files.drop(self.spark, f"{self._dir(name)}/{n}")
        held = {path for i in ids[-keep:] for path in self._parsed(name, i)[1].get("folders", {}).values()}
        for n in files.names(self.spark, f"{self._dir(name)}/held"):
            if n not in held:
                files.drop(self.spark, f"{self._dir(name)}/held/{n}")

    def hold(self, name: str, df: DataFrame, what: str) -> str:
        """Writes rows that a coming manifest is to carry, into a folder of their own; until then no manifest knows them."""
        folder = f"{what}-{uuid.uuid4().hex}"
        df.write.parquet(f"{self._dir(name)}/held/{folder}")
        return folder

    def held(self, name: str, what: str) -> DataFrame | None:
        """Rows that the newest manifest carries."""
        folder = self.state(name).get("folders", {}).get(what)
        return self.folder(name, folder) if folder else None

    def folder(self, name: str, folder: str) -> DataFrame:
        return self.spark.read.parquet(f"{self._dir(name)}/held/{folder}")

    def purge(self, name: str, before: str) -> int:
        """Retention: a new manifest without the buckets before a bound; their files go with their versions."""
        return self.record(name, self.state(name), lambda s: s.bucket < before)

    def warm(self, name: str) -> DataFrame:
        """Holds a view in memory, sorted, a small one as one partition: its batches' minima and maxima act as an index."""
        if name not in self.hot:
            keys = [*self.defs[name].dims, *(["period"] if self.defs[name].grain else [])]
            one = self.read(name)
            one = one.coalesce(1) if self.rows(name) <= LOCAL_ROWS else one.repartitionByRange(*keys)
            self.hot[name] = (one.sortWithinPartitions(*keys) if keys else one).persist()
            self.hot[name].count()
        return self.hot[name]

    def cool(self, name: str) -> None:
        if name in self.hot:
            self.hot.pop(name).unpersist()

    def read(self, name: str, ident: int | None = None, lo: str | None = None, hi: str | None = None, schema=None) -> DataFrame:
        """The view as a manifest has it, only the shards that meet [lo, hi); paths are listed, no folder is scanned."""
        if ident is None and name in self.hot:
            return self.hot[name]  # the caller's range filter prunes batches
        shards = self.shards_in(name, ident, lo, hi)
        schema = schema or self.schema(name)
        if not shards:
            return self.spark.createDataFrame([], schema)
        key = ("frame", name, tuple((s.bucket, s.version) for s in shards))
        if key not in self._mapped:
            self._mapped[key] = self.spark.read.schema(schema).parquet(*[f"{self._dir(name)}/v={s.version}/bucket={s.bucket}" for s in shards])
        return self._mapped[key]

    def schema(self, name: str):
        key = f"schema {name}"
        if key not in self.__dict__:
            s = next(iter(self.manifest(name).values()))
            self.__dict__[key] = self.spark.read.parquet(f"{self._dir(name)}/v={s.version}/bucket={s.bucket}").schema
        return self.__dict__[key]

    def shards_in(self, name: str, ident: int | None = None, lo: str | None = None, hi: str | None = None) -> list[Shard]:
        def meets(b):
            n = len(b)
            return b == "all" or (lo is None or b >= lo[:n]) and (hi is None or b < hi[:n] or b == hi[:n] and not _at_start(hi, n))

        return [s for b, s in sorted(self.manifest(name, ident).items()) if meets(b)]

    def rows(self, name: str, ident: int | None = None, lo: str | None = None, hi: str | None = None) -> int:
        """Rows of the shards in range, from the manifest alone."""
        return sum(s.rows for s in self.shards_in(name, ident, lo, hi))

    def bytes(self, name: str) -> int:
        return sum(files.size(self.spark, f"{self._dir(name)}/v={s.version}/bucket={s.bucket}") for s in self.manifest(name).values())


def _at_start(hi: str, n: int) -> bool:
    """Whether a time is the start of the bucket that its first n characters name."""
    return (hi + "0000-01-01 00:00:00"[len(hi):])[n:] in ("-01-01 00:00:00"[n - 4 :], "")


_held: dict = {}


def session_catalog(spark: SparkSession, sf_dir: str) -> Catalog:
    """One catalogue for a session and folder, in the shared folder; views are built when first asked for."""
    key = (id(spark.sparkContext), spark.sparkContext.applicationId, sf_dir)
    if key not in _held:
        _held[key] = Catalog(spark, f"{files.shared_folder(spark)}/views-{uuid.uuid4().hex}")
    return _held[key]


def ensure(catalog: Catalog, cube: CubeDef, wide) -> None:
    """Builds and publishes a view if the catalogue lacks it; wide: a function that gives the wide frame."""
    if cube.name not in catalog.defs:
        catalog.publish(cube, build_cube(wide(), cube))
