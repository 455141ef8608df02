"""Language-model scores of a hashed maximum-entropy model with a class-factored softmax.

log P(word | context) = log P(class | context) + log P(word | class).
Classes: the end of a text, each of the most frequent words, and for all other words classes by their ending.
The class factor is a softmax whose weights belong to hashed features: the previous class (bigram), the one before it
(skip), both together (trigram), and a constant. Its training data are counts of (context, class) over all training
texts, gathered once; every step computes expected feature counts from them in parallel, and the driver takes
one gradient step, each weight scaled by its expected count. The word factor is the maximum-likelihood share of the word
in its class, with the Good-Turing share of once-seen words kept for unknown ones, so all adds up to 1.

Word counts cover all training texts. The counts of the most frequent words are broadcast (a fixed number of
entries); occurrences of other words meet their counts in a join on the word's 64-bit hash (two words of one hash
would share a count).

Defined cases: null and empty texts are one end token; a null id is held out; repeated rows are counted and scored
row by row; with no training text at all every word is unknown; an empty table gives an empty result; other
columns are ignored.
"""

import uuid
import zlib
from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from .common import byte_texts, held_out, pick, text_slices, worker_cache, written
from .ngram_join import mix

#: Classes of single words (the end is class 0), classes by ending, hashed features, steps, words with broadcast counts.
SINGLE, ENDINGS, FEATURES, STEPS, HEAD = 96, 64, 1 << 13, 14, 1 << 17
#: Text bytes handled at a time, words a task counts before it sends, words a worker remembers, pseudo-count of a step.
TEXT_BYTES, COUNTED, REMEMBERED, DAMP = 4 << 20, 400_000, 400_000, 2.0
CLASSES = SINGLE + ENDINGS
START = CLASSES  # stands before a text
END_WORD = b"\n"  # no word holds white space


def word_hash(word: bytes) -> int:
    x = xxhash.xxh3_64_intdigest(word)
    return x - (1 << 64) if x >> 63 else x


def ending_class(word: bytes) -> int:
    bare = word.rstrip(b".,;:!?")
    return SINGLE + zlib.crc32(bare[-2:] + b"." * (bare != word)) % ENDINGS


def tokens_of(text: bytes) -> list:
    """Words with A-Z lower-cased (bytes: ASCII white space parts them), then the end."""
    words = text.lower().split()
    words.append(END_WORD)
    return words


def _feature_rows(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Hashed features of contexts: constant, previous class, the class before it, both."""
    pair = (second * (CLASSES + 1) + first).astype(np.uint64)
    hashed = lambda kind, code: (mix(code.astype(np.uint64) * np.uint64(4) + np.uint64(kind)) % np.uint64(FEATURES - 1)).astype(np.int64) + 1
    return np.stack([np.zeros(len(first), dtype=np.int64), hashed(1, first), hashed(2, second), hashed(3, pair)], axis=1)


def class_log_probs(weights: np.ndarray, first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Natural log P(class | context), a row for each context."""
    z = weights[_feature_rows(first, second)].sum(axis=1)
    z -= z.max(axis=1, keepdims=True)
    return z - np.log(np.exp(z).sum(axis=1, keepdims=True))


class Words(dict):
    """Word -> its place among the frequent words, or -1 - a slot in the list of others met."""

    def __init__(self, hashes: np.ndarray, places: np.ndarray):
        super().__init__()
        self.hashes, self.places = hashes, places  # sorted
        self.other_hash, self.other_class = [], []

    def __missing__(self, word: bytes) -> int:
        h = word_hash(word)
        i = int(np.searchsorted(self.hashes, h))
        if i < len(self.hashes) and self.hashes[i] == h:
            code = int(self.places[i])
        else:
            self.other_hash.append(h)
            self.other_class.append(ending_class(word))
            code = -len(self.other_hash)
        self[word] = code
        return code

    def tidy(self):
        if len(self) > REMEMBERED:
            self.clear()
            self.other_hash, self.other_class = [], []


def _count_words(rows: DataFrame) -> DataFrame:
    """(hash, ending, n) over all texts of the rows."""

    def run(batches):
        seen: Counter = Counter()

        def sent():
            words = list(seen)
            yield pa.RecordBatch.from_arrays([pa.array([word_hash(w) for w in words], pa.int64()), pa.array([0 if w == END_WORD else ending_class(w) for w in words], pa.int32()), pa.array([seen[w] for w in words], pa.int64())], names=["hash", "ending", "n"])

        for batch in batches:
            for text in byte_texts(batch.column(0)):
                seen.update(tokens_of(text))
                if len(seen) > COUNTED:
                    yield from sent()
                    seen.clear()
        yield from sent()

    return rows.select("text").mapInArrow(run, "hash long, ending int, n long").groupBy("hash").agg(F.first("ending").alias("ending"), F.sum("n").alias("n"))


def _class_array(codes: np.ndarray, known: Words, head_class: np.ndarray) -> np.ndarray:
    if not known.other_class:
        return head_class[codes]
    other = np.array(known.other_class, dtype=np.int32)
    return np.where(codes >= 0, head_class[np.maximum(codes, 0)] if len(head_class) else 0, other[np.maximum(-codes - 1, 0)])


def _coded(texts: list, known: Words, head_class: np.ndarray):
    """Of all tokens: codes, classes, the two previous classes, and the text each belongs to."""
    tokens = [tokens_of(t) for t in texts]
    sizes = np.array([len(t) for t in tokens])
    codes = np.fromiter(map(known.__getitem__, chain.from_iterable(tokens)), dtype=np.int32, count=int(sizes.sum()))
    classes = _class_array(codes, known, head_class)
    text = np.repeat(np.arange(len(texts), dtype=np.int32), sizes)
    begin = np.cumsum(sizes) - sizes
    first, second = np.empty(len(codes), dtype=np.int32), np.empty(len(codes), dtype=np.int32)
    first[1:], second[2:] = classes[:-1], classes[:-2]
    first[begin] = second[begin] = START
    second[(begin + 1)[sizes > 1]] = START
    return codes, classes, first, second, text


class Lexicon:
    """What is broadcast of the words: hashes of the frequent ones (sorted), their counts and classes; statistics of classes."""

    def __init__(self, hashes, endings, counts, total: int, distinct: int, stats: dict):
        """hashes, endings, counts: arrays by falling count; stats: ending -> (tokens, words seen once) over all words."""
        self.total, self.distinct = total, distinct
        tokens = np.zeros(CLASSES)
        once = np.zeros(CLASSES)
        for k, (n, ones) in stats.items():
            tokens[k], once[k] = n, ones
        classes = endings.astype(np.int32)
        for k, i in enumerate(np.flatnonzero(classes)[: SINGLE - 1], start=1):
            tokens[classes[i]] -= counts[i]
            once[classes[i]] -= counts[i] == 1
            tokens[k] = counts[i]
            classes[i] = k
        order = np.argsort(hashes)
        self.hashes, self.counts, self.classes = hashes[order], counts[order], classes[order]
        self.unknown = (once + 0.5) / (tokens + 1)
        self.tokens = tokens

    def base(self, n):
        return np.log10((n + 0.1) / (self.total + 0.1 * (self.distinct + 1)))

    def word_log10(self) -> np.ndarray:
        """log10 P(word | class) of the frequent words."""
        k = self.classes
        return np.where(k < SINGLE, 0.0, np.log10((1 - self.unknown[k]) * self.counts / np.maximum(self.tokens[k], 1)))

    def parts(self):
        return self.total, self.distinct, self.hashes, self.counts, self.classes, self.unknown, self.tokens


def _context_counts(rows: DataFrame, shared, token: str) -> DataFrame:
    """(second, counts): for each class before the previous one, a dense array previous x class of counts."""
    shape = (CLASSES + 1, CLASSES + 1, CLASSES)

    def count(batches):
        hashes, classes = shared.value[2], shared.value[4]
        known = worker_cache("lm words", token, lambda: Words(hashes, np.arange(len(hashes))))
        dense = np.zeros(np.prod(shape), dtype=np.int64)
        for batch in batches:
            for _, _, texts in text_slices(batch.column(0), TEXT_BYTES):
                known.tidy()
                _, c, first, second, _ = _coded(texts, known, classes)
                dense += np.bincount((second * (CLASSES + 1) + first) * CLASSES + c, minlength=len(dense))
        dense = dense.reshape(shape[0], -1)
        for s in range(shape[0]):
            at = np.flatnonzero(dense[s])
            if len(at):
                yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([at.astype("<i4").tobytes()], pa.binary()), pa.array([dense[s][at].astype("<i8").tobytes()], pa.binary())], names=["second", "cells", "n"])

    def merge(batches):
        sums: dict = {}
        for batch in batches:
            for s, cells, n in zip(*(batch.column(i).to_pylist() for i in range(3))):
                sums.setdefault(s, np.zeros(shape[1] * shape[2], dtype=np.int64))[np.frombuffer(cells, dtype="<i4")] += np.frombuffer(n, dtype="<i8")
        for s, x in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([x.astype("<i8").tobytes()], pa.binary())], names=["second", "n"])

    return rows.select("text").mapInArrow(count, "second int, cells binary, n binary").repartition(12, "second").mapInArrow(merge, "second int, n binary")


def train_classes(contexts: DataFrame, steps: int = STEPS, damp: float = DAMP) -> np.ndarray:
    """Weights (feature x class). Each step is one pass over the gathered context counts."""
    spark = contexts.sparkSession
    weights = np.zeros((FEATURES, CLASSES), dtype=np.float32)

    def expected(batches, current, model: bool):
        out = np.zeros((FEATURES, CLASSES))
        first = np.arange(CLASSES + 1)
        for batch in batches:
            for s, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                counts = np.frombuffer(blob, dtype="<i8").reshape(CLASSES + 1, CLASSES).astype(np.float64)
                second = np.full(CLASSES + 1, s)
                if model:
                    counts = counts.sum(axis=1, keepdims=True) * np.exp(class_log_probs(current, first, second))
                for f in _feature_rows(first, second).T:
                    np.add.at(out, f, counts)
        at = np.flatnonzero(out.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array([at.astype("<i4").tobytes()], pa.binary()), pa.array([out[at].astype("<f4").tobytes()], pa.binary())], names=["rows", "sums"])

    def gathered(model: bool):
        shared = spark.sparkContext.broadcast(weights)
        parts = contexts.mapInArrow(lambda batches: expected(batches, shared.value, model), "rows binary, sums binary").collect()
        shared.destroy()
        out = np.zeros((FEATURES, CLASSES))
        for part in parts:  # only the features that a task has met
            at = np.frombuffer(part.rows, dtype="<i4")
            out[at] += np.frombuffer(part.sums, dtype="<f4").reshape(len(at), CLASSES)
        return out

    seen = gathered(False)
    start = seen[0] + 0.5
    weights[0] = np.log(start / start.sum())
    for _ in range(steps):
        model = gathered(True)
        step = (seen - model) / (2 * (model + damp))  # half a diagonal Newton step; four features act together
        weights = (weights + np.clip(step, -1, 1)).astype(np.float32)
    return weights


def score_texts(docs: DataFrame, folds: int = 10, head: int = HEAD, steps: int = STEPS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score (log10) of every text; learns from those not held out."""
    spark = docs.sparkSession
    rows = pick(docs, doc_id=doc_id, text=text).withColumn("held_out", held_out(F.col("doc_id"), folds))
    train = rows.where(~F.col("held_out"))
    counts = written(_count_words(train), spark, "word-counts")
    overall = counts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("total"), F.count("*").alias("distinct")).first()
    stats = {r.ending: (r.n, r.ones) for r in counts.groupBy("ending").agg(F.sum("n").alias("n"), F.sum((F.col("n") == 1).cast("long")).alias("ones")).collect()}
    top = counts.select("hash", "ending", "n").orderBy(F.desc("n"), "hash").limit(head).toArrow()
    lexicon = Lexicon(*(top.column(i).to_numpy() for i in range(3)), overall.total, overall.distinct, stats)
    words, token = spark.sparkContext.broadcast(lexicon.parts()), uuid.uuid4().hex
    contexts = written(_context_counts(train, words, token), spark, "contexts")
    weights = train_classes(contexts, steps)
    model = spark.sparkContext.broadcast((lexicon.base(lexicon.counts), lexicon.word_log10(), weights))

    def score(batches):
        hashes, classes = words.value[2], words.value[4]
        base, inside, w = model.value
        known = worker_cache("lm words", token, lambda: Words(hashes, np.arange(len(hashes))))
        contexts = (CLASSES + 1) ** 2
        table, ready = worker_cache("lm classes", token, lambda: (np.zeros((contexts, CLASSES), dtype=np.float32), np.zeros(contexts, dtype=bool)))
        for batch in batches:
            for lo, hi, texts in text_slices(batch.column(3), TEXT_BYTES):
                known.tidy()
                n = hi - lo
                codes, c, first, second, of = _coded(texts, known, classes)
                context = second * (CLASSES + 1) + first
                met = np.zeros(contexts, dtype=bool)
                met[context] = True
                new = np.flatnonzero(met & ~ready)
                for i in range(0, len(new), 4096):
                    at = new[i : i + 4096]
                    table[at] = class_log_probs(w, at % (CLASSES + 1), at // (CLASSES + 1)) / np.log(10)
                ready[new] = True
                score = np.bincount(of, table[context, c].astype(np.float64), minlength=n)
                frequent = codes >= 0
                at, who = codes[frequent], of[frequent]
                plain = np.bincount(who, base[at], minlength=n) if len(at) else np.zeros(n)
                score += np.bincount(who, inside[at], minlength=n) if len(at) else 0
                rare, occurrences = np.unique(of[~frequent].astype(np.int64) * (1 << 32) + (-codes[~frequent] - 1), return_counts=True)
                slot = rare & ((1 << 32) - 1)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(lo, n), batch.column(1).slice(lo, n), batch.column(2).slice(lo, n),
                        pa.array(np.bincount(of, minlength=n), pa.int64()), pa.array(np.bincount(who, minlength=n), pa.int64()), pa.array(plain), pa.array(score),
                        pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()),
                    ], names=names)
                if len(rare):
                    uid = batch.column(0).slice(lo, n).to_numpy()[rare >> 32]
                    m = len(rare)
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(uid), pa.nulls(m, pa.int64()), pa.nulls(m, pa.bool_()), pa.array(occurrences, pa.int64()), pa.nulls(m, pa.int64()), pa.nulls(m, pa.float64()), pa.nulls(m, pa.float64()),
                            pa.array(np.array(known.other_hash, dtype=np.int64)[slot]), pa.array(np.array(known.other_class, dtype=np.int32)[slot]),
                        ], names=names)

    names = ["uid", "doc_id", "held_out", "n", "n_known", "base", "score", "hash", "ending"]
    schema = "uid long, doc_id long, held_out boolean, n long, n_known long, base double, score double, hash long, ending int"
    numbered = rows.select(F.monotonically_increasing_id().alias("uid"), "doc_id", "held_out", "text")
    scored = written(numbered.mapInArrow(score, schema), spark, "scored")
    rare = scored.where("hash is not null").select("uid", "n", "hash", "ending").join(counts.select("hash", F.col("n").alias("c")), "hash", "left")
    unknown = F.array(*[F.lit(float(x)) for x in lexicon.unknown])
    size = F.array(*[F.lit(float(max(1.0, x))) for x in lexicon.tokens])
    u, t, c = F.get(unknown, F.col("ending")), F.get(size, F.col("ending")), F.coalesce("c", F.lit(0))
    floor = overall.total + 0.1 * (overall.distinct + 1)
    sums = rare.groupBy("uid").agg(
        F.sum(F.when(c > 0, F.col("n")).otherwise(0)).alias("more_known"),
        F.sum(F.col("n") * F.log10((c + 0.1) / F.lit(floor))).alias("more_base"),
        F.sum(F.col("n") * F.log10(F.when(c > 0, (1 - u) * c / t).otherwise(u))).alias("more_score"),
    )
    zero = lambda name: F.coalesce(name, F.lit(0))
    return scored.where("hash is null").join(sums, "uid", "left").select(
        "doc_id", "held_out", F.col("n").alias("n_tokens"), (F.col("n_known") + zero("more_known")).alias("n_known"), F.lit(overall.total).cast("long").alias("train_tokens"),
        (F.col("base") + zero("more_base")).alias("base_score"), (F.col("score") + zero("more_score")).alias("score"),
    )
