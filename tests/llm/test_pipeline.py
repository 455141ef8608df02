"""The pipeline's stages against plain rules on small tables, and its edges."""

import hashlib
import time
from pathlib import Path

import numpy as np
from cubeserve import _tokenizer_assets as P
import pyarrow.parquet as pq
from pyspark.sql import functions as F

import corpus_pipeline
from cubeserve.llm import toxicity
from cubeserve.llm.common import CLEANUP, release_caches, written

SF = "/root/testdata/sf0.01"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(spark):
    from test_ngram_join import brute
    from test_operators import base_spans, encoding, hits

    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "ngram_jaccard_join", "benchmark_decontamination", "secret_scans", "byte_level_bpe"]
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, SF), spark, name)
        assert docs.columns == COLUMNS
        kept[name] = {r.doc_id: r.text for r in docs.collect()}
    whole = {r["doc_id"]: r["text"] for r in pq.read_table(f"{SF}/documents.parquet").to_pylist()}
    toxic = {r["doc_id"] for r in pq.read_table(f"{SF}/labels.parquet").to_pylist() if r["toxic"]}
    assert kept["toxicity"].items() <= whole.items() and len(set(kept["toxicity"]) & toxic) < 0.5 * len(toxic)
    classes, _ = brute(list(kept["toxicity"].items()))
    assert set(kept["ngram_jaccard_join"]) == {d for d, (_, c) in classes.items() if c == d}
    items = [(r["item_id"], r["text"]) for r in pq.read_table(f"{SF}/benchmark.parquet").to_pylist()]
    clean = {d for d, _, n, _ in hits(list(kept["ngram_jaccard_join"].items()), items) if n == 0}
    assert set(kept["benchmark_decontamination"]) == clean
    assert set(kept["secret_scans"]) == clean
    for d, t in kept["secret_scans"].items():
        assert not base_spans(t)
        if not base_spans(kept["benchmark_decontamination"][d]):
            assert t == kept["benchmark_decontamination"][d]
    enc = encoding()
    out = {r.doc_id: (r.n_tokens, r.ids_sha256) for r in corpus_pipeline.STAGES[-1][1](spark, docs, SF).collect()}
    want = {d: enc.encode_ordinary(t or "") for d, t in kept["secret_scans"].items()}
    assert out == {d: (len(x), hashlib.sha256(np.array(x, dtype="<u4").tobytes()).hexdigest()) for d, x in want.items()}


def test_edges(spark):
    rows = [(None, None, None, None, None), (None, "some text here", "en", "s", 3), (1, "same words over and over again", "en", "s", 1), (1, "same words over and over again", "en", "s", 1), (2, "same words over and over again", "en", "s", 1), (3, "", "en", None, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs.limit(0), SF).count() == 0
        out = stage(spark, docs, SF)
        assert out.columns == COLUMNS
        assert sorted(str(r.doc_id) for r in out.collect()) == (["1", "3", "None", "None"] if name == "ngram_jaccard_join" else ["1", "1", "2", "3", "None", "None"])
    assert corpus_pipeline.STAGES[-1][1](spark, docs, SF).count() == 6
    assert P.PATTERN


def test_one_id_on_different_texts(spark):
    """An id on a text of its own and on a copy loses the copy only, and so do the copies of its own text."""
    a, b, c, d = ("alpha beta gamma delta epsilon zeta", "one two three four five six seven", "red green blue cyan pink grey", "oak elm ash fir yew")
    rows = [(1, b), (5, a), (5, b), (6, a), (7, c), (7, d), (7, d), (8, ""), (8, c), (9, "alone")]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = corpus_pipeline.keep_one_of_each_group(spark, docs, SF)
    assert got.columns == COLUMNS
    assert sorted((r.doc_id, r.text) for r in got.collect()) == sorted([(1, b), (5, a), (7, c), (7, d), (8, ""), (9, "alone")])


def test_written_leaves_no_shuffle_files(spark):
    """Shuffle files of an intermediate table go with its write, and the setting is as before."""
    files = lambda: {f.name for d in spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs() for f in Path(d.getPath()).rglob("shuffle_*")}
    before, setting = files(), spark.conf.get(CLEANUP)
    table = written(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), spark, "grouped")
    for _ in range(50):
        if files() <= before:
            break
        time.sleep(0.2)
    assert files() <= before and spark.conf.get(CLEANUP) == setting
    assert sum(r["count"] for r in table.collect()) == 1000


def test_training_frees_the_driver(spark):
    """What training took on the driver is handed back: a process that trained three times holds little more than one that trained once."""
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    held = []
    for _ in range(3):
        toxicity.train(docs, labels)
        release_caches()
        held.append(int(Path("/proc/self/statm").read_text().split()[1]) * 4096 / 1e6)
    assert held[2] < held[0] + 40


def test_stages_begin_in_free_memory(spark):
    """Each stage lets the executors (here the driver's JVM) collect their garbage before it takes memory of its own."""
    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    full = lambda: sum(b.getCollectionCount() for b in beans if "Old" in b.getName() or "MarkSweep" in b.getName())
    docs = spark.createDataFrame([(1, "some text here", "en", "s", 14)], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        before = full()
        assert stage(spark, docs, SF).count() == 1
        assert full() > before
