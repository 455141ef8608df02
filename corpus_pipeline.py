"""A corpus pipeline of five stages over `documents`, each calling one operator of cubeserve.llm.

A stage gets all rows that its predecessor kept; all but the last return the columns of `documents`. Rows with a
null id or text pass through the filters unless an operator's rule rejects them; an empty table stays empty.
"""

import functools

from cubeserve import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, functions as F

from cubeserve.llm import byte_bpe, decontaminate, ngram_join, secrets, toxicity
from cubeserve.llm.common import collect_garbage, written

#: Words that a worker of the last stage remembers: fewer than alone, since executors still hold what earlier stages took.
CACHE_WORDS = 150_000
#: Up to so many rejected ids are broadcast; beyond it they are joined by a shuffle.
BROADCAST_ROWS = 200_000


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the model, trained on the labelled rows outside the held-out fold, does not call toxic."""
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.score_toxicity(docs, model, carry=True).where("predicted = 0").select("row.*")


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of the texts that similarity links join, one with the smallest id; rows without id stay.

    Rows are told apart by id and text: an id on two different texts loses only those that are copies.
    """
    classes, _ = ngram_join.jaccard_join(docs)
    classes = written(classes.select("doc_id", "set_id", "component_id", "root").where("doc_id is not null"), spark, "classes")
    repeated = classes.groupBy("doc_id").count().where("count > 1").select("doc_id")
    others = classes.where(F.col("doc_id") != F.col("component_id")).select("doc_id").distinct()
    if repeated.isEmpty():
        others = F.broadcast(others) if others.count() <= BROADCAST_ROWS else others
        return docs.join(others, "doc_id", "left_anti").select(*docs.columns)
    repeated = written(repeated, spark, "repeated")
    single = docs.join(others.unionByName(repeated).distinct(), "doc_id", "left_anti").select(*docs.columns)
    rows = docs.join(repeated, "doc_id", "left_semi").select(F.monotonically_increasing_id().alias("row_id"), *docs.columns)
    rows = written(rows, spark, "repeated-rows")
    sets = ngram_join.text_sets(rows, "row_id").select(F.col("doc_id").alias("row_id"), "set_id")
    kept = classes.where(F.col("doc_id") == F.col("component_id")).join(repeated, "doc_id", "left_semi")
    kept = kept.groupBy("doc_id", F.coalesce("root", "set_id").alias("root")).agg(F.min("set_id").alias("set_id"))
    chosen = rows.join(sets, "row_id").join(kept, ["doc_id", "set_id"]).groupBy("doc_id", "set_id").agg(F.min("row_id").alias("row_id")).select("row_id")
    return single.unionByName(rows.join(chosen, "row_id", "left_semi").select(*docs.columns))


def reject_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without any passage of a benchmark item."""
    found = decontaminate.find_benchmark_passages(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), carry=True)
    return found.where("n_hit = 0").select("row.*")


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, secrets in their texts replaced by a sign, n_chars as the text then has."""
    return secrets.redact_secrets(docs).withColumn("n_chars", F.length("text").cast("long"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, and digests of them and of what they decode to."""
    coded = byte_bpe.encode_texts(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, round_trip=True, cache_words=CACHE_WORDS)
    return coded.select("doc_id", "n_tokens", "ids", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def _in_free_memory(stage):
    """The stage, begun when the executors have given up what earlier stages left in their heaps."""

    @functools.wraps(stage)
    def begun(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        collect_garbage(spark)
        return stage(spark, docs, sf_dir)

    return begun


STAGES = [
    ("toxicity", _in_free_memory(reject_toxic)),
    ("ngram_jaccard_join", _in_free_memory(keep_one_of_each_group)),
    ("benchmark_decontamination", _in_free_memory(reject_contaminated)),
    ("secret_scans", _in_free_memory(redact)),
    ("byte_level_bpe", _in_free_memory(encode)),
]

#: Nearest neighbours and byte-pair merges have no SQL twin; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), spark, f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
