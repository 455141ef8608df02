"""What several operators share: input shaping, worker-wide caches, written intermediate tables."""

import ctypes
import gc
import sys
import uuid

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F, types as T

#: Setting by which Spark removes the shuffle files of a query when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def pick(df: DataFrame, carry: bool = False, **columns: str) -> DataFrame:
    """The named columns under fixed names; all else, clashing names included, stays behind, or with carry in one struct `row`.

    A carried string `text` is not sent twice: `texts_of` finds it in the row.
    """
    kinds = {"doc_id": "long", "vec_id": "long", "page_id": "long", "conv_id": "long", "turn": "long"}
    whole = [F.struct(*[df[c] for c in df.columns]).alias("row")] if carry else []
    if carry and df.schema[columns["text"]].dataType == T.StringType():
        columns.pop("text")
    return df.select(*[df[name].cast(kinds.get(fixed, "string") if fixed != "embedding" else df.schema[name].dataType).alias(fixed) for fixed, name in columns.items()], *whole)


def carried(ddl: str, df: DataFrame, carry: bool) -> T.StructType:
    """The schema of an operator's rows, with the input row behind them if it is carried."""
    out = T.StructType.fromDDL(ddl)
    return out.add("row", T.StructType(df.schema.fields)) if carry else out


def passed(batch, columns: list, names: list):
    """A batch of new columns, followed by the carried rows if the input has them."""
    more = [batch.column("row")] if "row" in batch.schema.names else []
    return pa.RecordBatch.from_arrays([*columns, *more], names=[*names, "row"][: len(columns) + len(more)])


def texts_of(batch, text: str):
    """The texts of a batch that `pick` made, wherever they are."""
    return batch.column("text") if "text" in batch.schema.names else batch.column("row").field(text)


def worker_cache(slot: str, token, make):
    """A value kept in a Python worker process from task to task; a slot holds that of its latest token only.

    Workers are reused by later operators, so a slot of another operator (another first word) frees the others.
    """
    store = sys.__dict__.setdefault("_cubeserve_worker_cache", {})
    if slot not in store or store[slot][0] != token:
        release_caches(slot.split()[0])
        store.pop(slot, None)
        store[slot] = (token, make())
    return store[slot][1]


def release_caches(but: str = "") -> None:
    """Frees what earlier operators left in this worker process, and hands free memory back to the system."""
    store = sys.__dict__.setdefault("_cubeserve_worker_cache", {})
    for slot in [s for s in store if s.split()[0] != but]:
        del store[slot]
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim:
        trim(0)


def collect_garbage(spark) -> None:
    """Lets the executors' JVMs collect their garbage, and so shrink, before a step whose Python workers need the room.

    A JVM grows to its limit on what is garbage long since and does not shrink by itself. One task a core reaches all
    executors that are idle; one missed costs memory, no result.
    """
    n = spark.sparkContext.defaultParallelism
    spark.range(0, n, 1, n).select(F.java_method(F.lit("java.lang.System"), F.lit("gc"))).collect()


def text_slices(column, most: int):
    """(lo, hi, UTF-8 bytes of these rows) of an Arrow string column, about `most` bytes at a time; null becomes empty."""
    raw = column.cast(pa.binary())
    sizes = pc.fill_null(pc.binary_length(raw), 0).to_pylist()
    for lo, hi in slices(sizes, most):
        yield lo, hi, [x or b"" for x in raw.slice(lo, hi - lo).to_pylist()]


def byte_texts(column) -> list:
    """UTF-8 bytes of an Arrow string column; null becomes empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def slices(sizes, most: int):
    """Ranges (lo, hi) of consecutive rows whose sizes sum to about `most`; a larger row stands alone."""
    lo, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > most:
            yield lo, i
            lo, total = i, 0
        total += n
    if lo < len(sizes):
        yield lo, len(sizes)


def written(df: DataFrame, spark, name: str) -> DataFrame:
    """Cuts the lineage: the rows as a Parquet table in the shared folder of spark.checkpoint.dir.

    Where that setting is empty (tests on one machine), checkpoint() is given a temporary folder. Shuffle files of the
    write go with it: they would otherwise stay until the driver happens to collect its garbage.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not folder and spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        folder = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    if not folder:
        import tempfile

        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        folder = tempfile.mkdtemp(prefix="cubeserve-")
        spark.sparkContext.setCheckpointDir(folder)
    path = f"{folder.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def running(items, first, step, none, chunk: int = 256):
    """Array of what a fold over an array gives out: step(state, item) is (next state, array to append).

    What is given out gathers in chunks, so that a long array is not copied for every item; `none` is the empty array.
    """

    bound = lambda x, use: F.get(F.transform(F.array(x), use), F.lit(0))  # noqa: E731  evaluates x once, however often it is used

    def inner(acc, item):
        state, more = step(acc["s"], item)
        return F.struct(state.alias("s"), F.concat(acc["out"], more).alias("out"))

    def outer(acc, part):
        made = F.aggregate(part, F.struct(acc["s"].alias("s"), none.alias("out")), inner)
        return bound(made, lambda m: F.struct(m["s"].alias("s"), F.concat(acc["out"], F.array(m["out"])).alias("out")))

    def whole(items):
        begins = F.sequence(F.lit(1), F.greatest(F.size(items), F.lit(1)), F.lit(chunk))
        start = F.struct(first.alias("s"), F.slice(F.array(none), 1, 0).alias("out"))
        return F.flatten(F.aggregate(F.transform(begins, lambda b: F.slice(items, b, F.lit(chunk))), start, outer, lambda acc: acc["out"]))

    return bound(items, whole)


def held_out(doc_id, folds: int):
    """crc32 of the id's text modulo folds is 0; a null id counts as held out, so nothing is learnt from it."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds, F.lit(0)) == 0
