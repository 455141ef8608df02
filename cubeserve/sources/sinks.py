"""Answers and views in other formats, and tables laid out for joins without an exchange."""

from pyspark.sql import DataFrame, functions as F

FORMATS = ("parquet", "orc", "json", "csv")


def export(df: DataFrame, path: str, kind: str = "parquet", by: tuple[str, ...] = ()) -> None:
    """Writes rows as files of a kind, in folders by some columns; csv has a header and carries plain columns only."""
    if kind not in FORMATS:
        raise ValueError(f"format {kind!r}; known are {FORMATS}")
    out = df.write.format(kind).mode("errorifexists")
    if kind == "csv":
        nested = [f.name for f in df.schema if f.dataType.typeName() in ("array", "map", "struct", "variant")]
        if nested:
            raise TypeError(f"csv cannot carry {nested}")
        out = out.option("header", True)
    (out.partitionBy(*by) if by else out).save(path)


def bucketed(df: DataFrame, table: str, keys: tuple[str, ...], n: int) -> DataFrame:
    """Saves rows as a table of n buckets by the keys, sorted in them: two such tables join on the keys without an exchange."""
    spread = df.repartition(n, *[F.col(k) for k in keys])  # one file a bucket
    spread.write.mode("overwrite").bucketBy(n, *keys).sortBy(*keys).saveAsTable(table)
    return df.sparkSession.table(table)
