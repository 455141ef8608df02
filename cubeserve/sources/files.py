"""Small metadata files and the shared folder, on whatever file system Spark reaches."""

from pyspark.sql import SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; in local mode without that setting, a temporary one of this session."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    import tempfile

    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="cubeserve-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def _fs(spark: SparkSession, path: str):
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p


def put(spark: SparkSession, path: str, text: str) -> bool:
    """Writes aside, then renames into place; False if the name is already taken (another writer was first)."""
    fs, to = _fs(spark, path)
    aside = spark._jvm.org.apache.hadoop.fs.Path(path + ".aside")
    out = fs.create(aside, True)
    try:
        out.write(bytearray(text.encode()))
    finally:
        out.close()
    if fs.exists(to):
        fs.delete(aside, False)
        return False
    return fs.rename(aside, to)


def get(spark: SparkSession, path: str) -> str:
    fs, p = _fs(spark, path)
    stream = fs.open(p)
    try:
        return spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
    finally:
        stream.close()


def names(spark: SparkSession, folder: str) -> list[str]:
    fs, p = _fs(spark, folder)
    return sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []


def size(spark: SparkSession, folder: str) -> int:
    fs, p = _fs(spark, folder)
    return fs.getContentSummary(p).getLength()


def drop(spark: SparkSession, folder: str) -> None:
    fs, p = _fs(spark, folder)
    fs.delete(p, True)
