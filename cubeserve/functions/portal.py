"""For users of SQL: routed views under names, a table function of fragments, user-supplied measures and cost models."""

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F


def register_views(catalog, names) -> None:
    """Published views as temporary views."""
    for n in names:
        catalog.read(n).createOrReplaceTempView(n)


def register_fragments(spark: SparkSession, catalog, name: str = "fragments_of") -> None:
    """SQL table function fragments_of(view, lo, hi): bucket, version, rows, from the manifest pinned at registration."""
    pinned = {v: [(s.bucket, s.version, s.rows) for s in catalog.shards_in(v)] for v in catalog.defs}

    @F.udtf(returnType="bucket string, version int, rows long")
    class Fragments:
        def eval(self, view: str, lo: str, hi: str):
            for bucket, version, rows in pinned.get(view, []):
                n = len(bucket)  # the range is half open: a shard that begins at hi is out
                if bucket == "all" or (lo is None or bucket >= lo[:n]) and (hi is None or bucket < hi[:n] or bucket == hi[:n] and hi[n:].replace("-01", "").strip(" 0:.") != ""):
                    yield bucket, version, rows

    spark.udtf.register(name, Fragments)


def linear_latency(per_row: float, start: float = 1.0):
    """A user-supplied cost model as a vectorised function of rows: milliseconds."""

    def cost(rows: pd.Series) -> pd.Series:
        return start + rows * per_row

    return F.pandas_udf(cost, "double")


def user_measure(wide: DataFrame, keys: list[str], column: str, fold, name: str) -> DataFrame:
    """A grouped measure given as a Python function of a pandas series. Not distributive: such cubes cannot be rolled up."""
    return wide.groupBy(*keys).agg(F.pandas_udf(fold, "double")(F.col(column).cast("double")).alias(name))
