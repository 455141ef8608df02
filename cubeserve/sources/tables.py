"""The given tables, checked for zone-free timestamps."""

from pyspark.sql import DataFrame, SparkSession, types as T

#: Columns that the engine reads, with their types.
SCHEMAS = {
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of the folder; a zone-bound timestamp is refused, since days are cut without a zone."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    bound = [f.name for f in df.schema if isinstance(f.dataType, T.TimestampType)]
    if bound:
        raise TypeError(f"{name}: {bound} carry a time zone; store them as timestamp_ntz")
    return df


def stream(spark: SparkSession, folder: str, name: str, files_per_trigger: int = 1) -> DataFrame:
    """A folder of arriving files as a stream."""
    return spark.readStream.schema(SCHEMAS[name]).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
