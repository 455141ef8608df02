"""Benchmark decontamination with one Aho-Corasick automaton over word numbers.

Benchmark items are normalised to words; every run of `window` consecutive words (or the whole item, if
shorter) is a pattern. A document is scanned once, and hits are mapped back to code-point offsets of the
original text.

Defined cases: a null or wordless text has no words and no hits; an item without words has no windows; the
windows of an item with a null id mark words as hit and add no id; repeated items and repeated documents are handled row by row (an id is reported
once per document); an empty benchmark leaves every document clean; other columns are ignored.
"""

import re
import uuid

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import carried, passed, pick, release_caches, text_slices, texts_of, worker_cache

#: Patterns of one automaton come from at most so many bytes of benchmark text; beyond it more automata are made.
SHARD_BYTES = 32 << 20
#: Bytes of text handled at a time.
SLICE_BYTES = 4 << 20


def _fold_table() -> bytes:
    keep = [c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else c + 32 if 0x41 <= c <= 0x5A else 0x20 for c in range(256)]
    return bytes(keep)


def build_automaton(items, window: int):
    """(word -> number, automaton) for [(item_id, text bytes)]; None if there is no pattern."""
    fold, numbers, patterns = _fold_table(), {}, {}
    for item, text in items:
        ids = [numbers.setdefault(w, len(numbers) + 1) for w in text.translate(fold).split()]
        for i in range(max(1, len(ids) - window + 1) if ids else 0):
            patterns.setdefault(tuple(ids[i : i + window]), set()).add(item)
    if not patterns:
        return None
    machine = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
    for key, found in patterns.items():
        machine.add_word(key, (len(key), tuple(found)))
    machine.make_automaton()
    return numbers, machine


def merged(spans):
    """Sorted union of half-open ranges."""
    out = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return out


def original_offsets(folded: bytes, hits):
    """Code-point ranges of the word ranges `hits` (folding keeps every byte's place)."""
    words = [m.span() for m in re.finditer(rb"[^\x20]+", folded)]
    points = np.concatenate(([0], np.cumsum((np.frombuffer(folded, dtype=np.uint8) & 0xC0) != 0x80)))
    return [{"start": int(points[words[lo][0]]), "end": int(points[words[hi - 1][1]])} for lo, hi in hits]


def find_benchmark_passages(docs: DataFrame, benchmark: DataFrame, window: int = 10, shard_bytes: int = SHARD_BYTES, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", carry: bool = False) -> DataFrame:
    """doc_id, n_words, n_hit, items (sorted ids as strings), spans (code points in the original text); with carry also the input row.

    The automata are broadcast in shards of at most `shard_bytes` of benchmark text, so what one worker holds at
    a time is bounded; the documents are read once, whatever the number of shards.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_id).cast("string").alias("item"), F.col(item_text).cast("binary").alias("body")).where("body is not null")
    total = items.agg(F.coalesce(F.sum(F.octet_length("body")), F.lit(0))).first()[0]
    n = max(1, -(-total // shard_bytes))
    parts, token = [], uuid.uuid4().hex
    for i in range(n):  # the driver holds one shard at a time
        rows = items.where(F.pmod(F.xxhash64("item", "body"), F.lit(n)) == i).collect()
        parts.append(spark.sparkContext.broadcast([(r.item, bytes(r.body)) for r in rows]))

    def scan(batches):
        fold = _fold_table()
        release_caches("benchmark")  # what earlier operators left goes before the first batch comes
        for batch in batches:
            n_words, n_hit, named, spans = [], [], [], []
            for _, _, texts in text_slices(texts_of(batch, text), SLICE_BYTES if len(parts) == 1 else 16 * SLICE_BYTES):  # several automata are built again for each slice
                folded = [x.translate(fold) for x in texts]
                count, hits, found = [0] * len(folded), [[] for _ in folded], [set() for _ in folded]
                for k, part in enumerate(parts):
                    made = worker_cache("benchmark", (token, k), lambda p=part: build_automaton(p.value, window))
                    for j, body in enumerate(folded):
                        words = body.split()
                        count[j] = len(words)
                        if made and words:
                            numbers, machine = made
                            for end, (length, ids) in machine.iter(tuple(numbers.get(w, 0) for w in words)):
                                hits[j].append((end - length + 1, end + 1))
                                found[j].update(ids)
                hits = [merged(x) if x else x for x in hits]
                n_words += count
                n_hit += [sum(hi - lo for lo, hi in x) for x in hits]
                named += [sorted(x - {None}) for x in found]
                spans += [original_offsets(folded[j], x) if x else [] for j, x in enumerate(hits)]
            yield passed(
                batch,
                [
                    batch.column(0),
                    pa.array(n_words, pa.int64()),
                    pa.array(n_hit, pa.int64()),
                    pa.array(named, pa.list_(pa.string())),
                    pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))),
                ],
                ["doc_id", "n_words", "n_hit", "items", "spans"],
            )

    schema = carried("doc_id long, n_words long, n_hit long, items array<string>, spans array<struct<start:int,end:int>>", docs, carry)
    return pick(docs, carry, doc_id=doc_id, text=text).mapInArrow(scan, schema)
