"""Token counts by a two-tier map-side lookup.

Tier one is a broadcast table of the most frequent pre-tokens of all documents with their token counts (at most
`table_size` entries, so its size has a fixed bound). Tier two is a cache in each Python worker, which asks the
tokenizer once for a pre-token that the table lacks. The pre-tokens themselves never leave their task; only each
task's bounded summary of frequent ones is merged to find the table.

Defined cases: null and empty texts have 0 tokens and 0 bytes; texts that hold an added token's string, or
characters on which regex engines may differ, go to the tokenizer whole; repeated rows are counted row by row;
an empty table gives an empty result; other columns are ignored.
"""

import json
import os
import re
import uuid
from collections import Counter
from pathlib import Path

import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, functions as F
from tokenizers import Tokenizer

from .common import pick, worker_cache

#: Entries of the broadcast table, entries of one task's summary, entries of a worker's cache of misses.
TABLE_SIZE, SUMMARY_SIZE, CACHE_SIZE = 1 << 16, 1 << 14, 400_000
#: Characters on which all regex engines' classes agree.
UNUSUAL = re.compile("[^\t\n\r\x20-\x7e\xa1-\xac\xae-ɏ]")


class Lengths(dict):
    """Pre-token -> number of tokens; a missing one is encoded once and kept until the cache is full."""

    def __init__(self, frequent: dict, tokenizer: Tokenizer, limit: int):
        super().__init__(frequent)
        self.frequent, self.tokenizer, self.limit = frequent, tokenizer, len(frequent) + limit

    def __missing__(self, word: str) -> int:
        if len(self) >= self.limit:
            self.clear()
            self.update(self.frequent)
        self[word] = n = len(self.tokenizer.encode(word, add_special_tokens=False).ids)
        return n


def _frequent(docs: DataFrame, split: str, size: int, summary: int) -> list[str]:
    def summarise(batches):
        find, seen = regex.compile(split).findall, Counter()
        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(find(text))
                if len(seen) > 20 * summary:  # the rare ones go; this only decides what the table holds
                    seen = Counter(dict(seen.most_common(10 * summary)))
        top = seen.most_common(summary)
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], names=["word", "n"])

    counts = docs.where("text is not null").select("text").mapInArrow(summarise, "word string, n long")
    return [r.word for r in counts.groupBy("word").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "word").limit(size).collect()]


def count_tokens(docs: DataFrame, tokenizer_file: str, split: str, table_size: int = TABLE_SIZE, summary_size: int = SUMMARY_SIZE, cache_size: int = CACHE_SIZE, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens as the tokenizer of `tokenizer_file` counts them, without added special tokens.

    `split` is the pattern by which that tokenizer cuts a text into pre-tokens.
    """
    model = Path(tokenizer_file).read_text()
    added = [x["content"] for x in json.loads(model).get("added_tokens", [])]
    docs = pick(docs, doc_id=doc_id, text=text)
    tokenizer = Tokenizer.from_str(model)
    words = _frequent(docs, split, table_size, summary_size)
    lengths = bytes(min(255, len(x.ids)) for x in tokenizer.encode_batch(words, add_special_tokens=False))
    words, lengths = [w for w, n in zip(words, lengths) if n < 255], bytes(n for n in lengths if n < 255)
    table, token = docs.sparkSession.sparkContext.broadcast((model, words, lengths)), uuid.uuid4().hex

    def tier():
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        model, words, lengths = table.value
        made = Tokenizer.from_str(model)
        return made, Lengths(dict(zip(words, lengths)), made, cache_size)

    def count(batches):
        find, special = regex.compile(split).findall, re.compile("|".join(map(re.escape, added))) if added else None
        made, known = worker_cache("token lengths", token, tier)
        for batch in batches:
            n = []
            for body in batch.column(1).to_pylist():
                if not body:
                    n.append(0)
                elif UNUSUAL.search(body) or special and special.search(body):
                    n.append(len(made.encode(body, add_special_tokens=False).ids))
                else:
                    n.append(sum(map(known.__getitem__, find(body))))
            size = pc.fill_null(pc.binary_length(batch.column(1).cast(pa.binary())), 0).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), size, pa.array(n, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return docs.mapInArrow(count, "doc_id long, n_bytes long, n_tokens long")
