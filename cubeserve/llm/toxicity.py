"""Toxicity by the nearest labelled examples in exact TF-IDF cosine, found through a block-max inverted index.

Examples come from a bounded sample of the labelled training rows (`per_class` rows of each label, by the hash of
the id). All their words are features, and the words' beginnings of a few bytes, since one stem takes many endings.
No feature is left out: each weighs its TF-IDF times a factor above 0 that grows with its chi-square against the
label. The index holds posting lists in blocks of examples. A query adds up block maxima of its terms and visits
only blocks whose bound reaches its k-th similarity so far. Votes of the k nearest are
weighted by similarity and by how many rows an example stands for, then calibrated by isotonic regression on
leave-one-out votes.

Defined cases: null and empty texts, and texts without any word of an example, get the rate of such examples; rows
with a null label or id train nothing; of several labels for one id the highest counts, of several texts the first in byte order; repeated rows are scored row
by row; ties in similarity go to the smaller id; without any example every score is 0; other columns are ignored.
"""

import pickle
import uuid
from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import cloudpickle
from pyspark.sql import DataFrame, functions as F

from .common import carried, held_out, passed, pick, release_caches, text_slices, texts_of, worker_cache, written
from .decontaminate import _fold_table

#: Bound of the labelled sample (each label), neighbours, examples in a block, chi-square of half weight, texts scored together.
PER_CLASS, NEIGHBOURS, BLOCK, HALF_CHI2, BATCH = 2000, 15, 512, 30.0, 128
#: Bytes of texts, and of a single word, hashed at a time.
PART, LONG = 1 << 20, 1 << 16
#: Least factor of a feature's weight, whatever its chi-square.
LEAST_WEIGHT = 0.01
#: Lengths in bytes of the word beginnings that are features (marked by a ^), ascending.
STARTS = (4, 6, 8)


def feature_hashes(word: bytes) -> list:
    """64-bit hashes of a word and of its beginnings."""
    return digests([word])[0].tolist()


def digests(words: list):
    """(feature_hashes of all words, one after the other; how many each word has)."""
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ends, sizes = np.cumsum(lengths), 1 + sum((lengths >= k).astype(np.int64) for k in STARTS)
    out, place = np.empty(int(sizes.sum()), dtype=np.uint64), np.cumsum(sizes) - sizes
    for i, (own, hashes) in enumerate(_hashed(np.frombuffer(b"".join(words), dtype=np.uint8), ends - lengths, ends)):
        out[place[own] + i] = hashes
    return out, sizes


def _spread(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers by which every bit tells on all others."""
    for shift, factor in ((32, 0xD6E8FEB86659FD93), (29, 0xA0761D6478BD642F)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return x ^ (x >> np.uint64(32))


def _factors(lo: int, hi: int) -> np.ndarray:
    """What a byte at each of these places of a word is multiplied by."""
    return _spread(_spread(np.arange(lo + 1, hi + 1, dtype=np.uint64)))


def _hashed(body: np.ndarray, begin: np.ndarray, end: np.ndarray):
    """Of the words at these places: (numbers of the words, their hashes), then the same for each length of beginnings.

    A hash is the sum of all bytes times the factors of their places, spread, so running sums give those of all words.
    """
    short = np.minimum(end - begin, LONG)
    at = _ranges(begin, begin + short)
    sums, first = np.zeros(len(at) + 1, dtype=np.uint64), np.cumsum(short) - short
    np.cumsum(_factors(0, int(short.max(initial=0)))[at - np.repeat(begin, short)] * body[at], out=sums[1:])
    whole = sums[first + short] - sums[first]
    for i in np.flatnonzero(end - begin > LONG):  # the rest of very long words, piece by piece
        for lo in range(LONG, int(end[i] - begin[i]), LONG):
            piece = body[begin[i] + lo : min(begin[i] + lo + LONG, end[i])]
            whole[i : i + 1] += (_factors(lo, lo + len(piece)) * piece).sum(keepdims=True)
    yield np.arange(len(begin)), _spread(whole)
    for k in STARTS:
        own = np.flatnonzero(short >= k)
        yield own, _spread((sums[first[own] + k] - sums[first[own]]) ^ _spread(np.array([k << 32], dtype=np.uint64)))  # not that of a word of these bytes


def _features(texts: list):
    """(numbers of the texts, hashes of their features), a part of the folded texts at a time."""
    joined = b" ".join(texts) + b" "
    starts = np.cumsum([0, *(len(x) + 1 for x in texts)])
    lo = 0
    while lo < len(joined):
        hi = joined.find(b" ", min(lo + PART, len(joined) - 1)) + 1
        body = np.frombuffer(joined, dtype=np.uint8, count=hi - lo, offset=lo)
        edges = np.flatnonzero(np.diff((body != 0x20).view(np.int8), prepend=np.int8(0)))  # a part ends with a space
        owner = np.searchsorted(starts, edges[::2] + lo, side="right") - 1
        for own, hashes in _hashed(body, edges[::2], edges[1::2]):
            yield owner[own], hashes
        lo = hi


class Terms:
    """Finds the numbers of features among the sorted hashes, through where the hashes of each leading bits begin."""

    def __init__(self, hashes: np.ndarray):
        bits = max(1, (2 * len(hashes)).bit_length())
        self.n, self.shift = len(hashes), np.uint64(64 - bits)
        self.hashes = np.append(hashes, np.uint64(0xFFFFFFFFFFFFFFFF))
        self.first = np.searchsorted(hashes, np.arange(1 << bits, dtype=np.uint64) << self.shift).astype(np.int32)

    def numbers(self, asked: np.ndarray):
        """(number of each hash, whether it is there at all)."""
        at = self.first[asked >> self.shift]
        todo = np.flatnonzero(self.hashes[at] < asked)
        while len(todo):
            at[todo] += 1
            todo = todo[self.hashes[at[todo]] < asked[todo]]
        return at, (self.hashes[at] == asked) & (at < self.n)

    def counts(self, texts: list) -> list:
        """Of each folded text: (numbers of its features, sorted, and how often each occurs)."""
        keys, times = [], []
        for owner, hashes in _features(texts):
            at, met = self.numbers(hashes)
            key = np.sort(owner[met] * self.n + at[met])
            begin = np.flatnonzero(np.diff(key, prepend=-1))
            keys.append(key[begin])
            times.append(np.diff(begin, append=len(key)))
        key, times = np.concatenate([np.zeros(0, dtype=np.int64), *keys]), np.concatenate([np.zeros(0), *times])
        order = np.argsort(key, kind="stable")
        key = key[order]
        begin = np.flatnonzero(np.diff(key, prepend=-1))
        n = np.add.reduceat(times[order], begin) if len(key) else times
        key = key[begin]
        edge = np.searchsorted(key, np.arange(len(texts) + 1) * self.n)
        return [(key[a:b] - i * self.n, n[a:b]) for i, (a, b) in enumerate(zip(edge[:-1].tolist(), edge[1:].tolist()))]


def _ranges(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """All numbers of the ranges, one range after the other."""
    n = hi - lo
    ends = np.cumsum(n)
    out = np.repeat(hi - ends, n)
    out += np.arange(len(out))
    return out


class BlockMaxIndex:
    """Posting lists by term; the part of a list that lies in one block of examples is a run with its greatest weight.

    The lists of the most frequent terms are kept dense (an example without the term has weight 0), which lets many
    queries pass through a block of them in one matrix product; all others are sparse. Cosines found so are
    approximate in the last digits, and all that come near the k-th are computed again in double precision.
    """

    #: Lists kept dense at most; slack of single-precision cosines and of their bounds.
    DENSE, SLACK = 2048, 1e-4

    def __init__(self, ids, vectors, block: int, n_terms: int = 0):
        """vectors: a matrix example x term of rows of length 1 or 0, or (example, term, weight) of what is not 0 in it, example by example"""
        self.ids, self.block = np.asarray(ids, dtype=np.int64), block
        if isinstance(vectors, np.ndarray):
            n_terms = vectors.shape[1]
            vectors = (*np.nonzero(vectors), vectors[np.nonzero(vectors)])
        n = len(self.ids)
        self.own_term, self.own_weight = vectors[1].astype(np.int32, copy=False), vectors[2].astype(np.float64, copy=False)  # by example: for exact cosines
        self.own = np.searchsorted(vectors[0], np.arange(n + 1))
        self.blocks, self.n_terms = -(-n // block), n_terms
        often = np.bincount(vectors[1], minlength=n_terms)
        dense = np.sort(np.argsort(-often, kind="stable")[: self.DENSE])
        dense = dense[often[dense] * 32 >= max(n, 1)]  # a shorter list is better off sparse
        self.column = np.full(n_terms, -1, dtype=np.int32)
        self.column[dense] = np.arange(len(dense))
        at = self.column[vectors[1]]
        self.matrix = np.zeros((n, len(dense)), dtype=np.float32)
        self.matrix[vectors[0][at >= 0], at[at >= 0]] = vectors[2][at >= 0]
        edges = np.arange(0, n, block)
        self.peaks = np.maximum.reduceat(self.matrix, edges, axis=0) if n and len(dense) else np.zeros((self.blocks, len(dense)), dtype=np.float32)
        at = np.flatnonzero(at < 0)
        at = at[np.argsort(vectors[1][at], kind="stable")]
        example, weight, term = vectors[0][at].astype(np.int32), vectors[2][at].astype(np.float32), vectors[1][at]
        begin = np.flatnonzero((np.diff(term, prepend=-1) != 0) | (np.diff(example // block, prepend=-1) != 0))
        self.postings = np.stack((example, weight.view(np.int32)), axis=1).view(np.int64).ravel()  # both are found by one lookup
        self.begin = np.append(begin, len(term)).astype(np.int32)  # of runs, in the postings
        self.at_block = (example[begin] // block).astype(np.int16)
        self.maxima = np.maximum.reduceat(weight, begin) if len(begin) else np.zeros(0, dtype=np.float32)
        self.first = np.searchsorted(term[begin], np.arange(n_terms + 1))  # of terms, in the runs

    def nearest(self, queries: list, k: int, leave=None) -> list:
        """Of each query (terms, weights): (example, similarity) of the k most similar examples that share a term, ties
        to the smaller id; leave: an example for each query that does not count."""
        m, n = len(queries), len(self.ids)
        sizes = np.fromiter((len(t) for t, _ in queries), dtype=np.int64, count=m)
        if not n or not sizes.sum():
            return [(np.zeros(0, dtype=np.int64), np.zeros(0))] * m
        of, term, weight = np.repeat(np.arange(m), sizes), np.concatenate([t for t, _ in queries]), np.concatenate([w for _, w in queries]).astype(np.float64)
        column = self.column[term]
        dense = np.zeros((m, self.matrix.shape[1]), dtype=np.float32)
        dense[of[column >= 0], column[column >= 0]] = weight[column >= 0]
        rare = column < 0
        lo, hi = self.first[term[rare]], self.first[term[rare] + 1]
        runs, owner, weight = _ranges(lo, hi), np.repeat(of[rare], hi - lo), np.repeat(weight[rare], hi - lo)
        where = self.at_block[runs]
        bounds = np.bincount(owner * self.blocks + where, weight * self.maxima[runs], minlength=m * self.blocks).reshape(m, self.blocks) + dense @ self.peaks.T
        order = np.argsort(where, kind="stable")
        runs, owner, weight, edge = runs[order], owner[order], weight[order], np.searchsorted(where[order], np.arange(self.blocks + 1))
        best, found = np.zeros((m, k), dtype=np.float32), []
        for b in np.argsort(-bounds.max(axis=0), kind="stable"):
            alive = np.flatnonzero((bounds[:, b] > 0) & (bounds[:, b] >= best[:, 0] - self.SLACK))
            if not len(alive):
                continue
            begin, end = b * self.block, min(n, (b + 1) * self.block)
            sims = dense[alive] @ self.matrix[begin:end].T
            row = np.full(m, -1)
            row[alive] = np.arange(len(alive))
            part = slice(edge[b], edge[b + 1])
            r, o, w = runs[part], row[owner[part]], weight[part]
            if len(alive) < m:
                r, o, w = r[o >= 0], o[o >= 0], w[o >= 0]
            lo = self.begin[r].astype(np.int64)
            n_in = self.begin[r + 1] - lo
            met = self.postings.take(_ranges(lo, lo + n_in)).view(np.int32)
            cell, product = np.repeat(o * (end - begin) - begin, n_in), np.repeat(w, n_in)
            cell += met[::2]
            product *= met.view(np.float32)[1::2]
            sims += np.bincount(cell, product, minlength=sims.size).reshape(sims.shape)
            if leave is not None:
                own = leave[alive]
                here = (own >= begin) & (own < end)
                sims[np.flatnonzero(here), own[here] - begin] = 0
            q, e = np.nonzero((sims > 0) & (sims >= best[alive, :1] - self.SLACK))
            found.append((alive[q], e + begin, sims[q, e]))
            both = np.concatenate((best[alive], sims), axis=1)
            best[alive] = np.sort(np.partition(both, both.shape[1] - k, axis=1)[:, -k:], axis=1)
        q, e, s = (np.concatenate([x[i] for x in found]) if found else np.zeros(0, dtype=np.int64) for i in range(3))
        near = s >= best[q, 0] - self.SLACK if len(q) else q > 0
        q, e = q[near], e[near]
        order = np.lexsort((e, q))
        q, e = q[order], e[order]
        edge, whole, out = np.searchsorted(q, np.arange(m + 1)), np.zeros(self.n_terms), []
        for i, (t, w) in enumerate(queries):
            at = e[edge[i] : edge[i + 1]]
            if not len(at):
                out.append((at, np.zeros(0)))
                continue
            whole[t] = w
            lo, hi = self.own[at], self.own[at + 1]
            parts = list(map(slice, lo.tolist(), hi.tolist()))  # slices are copied faster than numbers are looked up
            products = whole.take(np.concatenate([self.own_term[x] for x in parts]))
            products *= np.concatenate([self.own_weight[x] for x in parts])
            sim = np.add.reduceat(products, np.cumsum(hi - lo) - (hi - lo))
            whole[t] = 0
            first = np.lexsort((self.ids[at], -np.round(sim, 12)))[:k]
            out.append((at[first], sim[first]))
        return out


def chi_square(with_it, pos_with_it, n: int, pos: int):
    """Of features that so many of n examples have, so many of them among the pos positive ones."""
    a, b = pos_with_it, with_it - pos_with_it
    c, d = pos - a, n - pos - b
    return n * (a * d - b * c) ** 2 / np.maximum(with_it * (n - with_it) * float(pos * (n - pos)), 1)


class Model:
    shared = None  # (broadcast, its name among the workers), set by training

    def __init__(self, examples, k: int = NEIGHBOURS, block: int = BLOCK, calibrate: bool = True):
        """examples: [(id, label, rows it stands for, hashes of its features, how often each occurs)]"""
        examples = sorted(examples, key=lambda e: (e[1], e[0]))  # a block holds one label, which keeps bounds low
        n, sizes = len(examples), np.array([len(e[3]) for e in examples], dtype=np.int64)
        self.k, self.block, self.sizes = k, block, sizes
        self.ids = np.array([e[0] for e in examples], dtype=np.int64)
        self.label, self.rows = np.array([e[1] for e in examples], dtype=np.int64), np.array([e[2] for e in examples])
        self.hashes, term = np.unique(np.concatenate([np.zeros(0, dtype=np.uint64), *(e[3] for e in examples)]), return_inverse=True)
        self.term = term.astype(np.int32)
        self.times = np.concatenate([np.zeros(0, dtype=np.float32), *(np.log(e[4]).astype(np.float32) + np.float32(1) for e in examples)])
        m, toxic = len(self.hashes), np.repeat(self.label > 0, sizes)
        self.with_it, self.with_toxic, self.toxic = np.bincount(self.term, minlength=m), np.bincount(self.term[toxic], minlength=m), int((self.label > 0).sum())
        self.idf = np.log((n + 1) / (self.with_it + 1)) + 1
        self.factor = self.idf * significance(chi_square(self.with_it, self.with_toxic, n, self.toxic))
        bare = sizes == 0
        self.bare = float((self.label * self.rows)[bare].sum() / (self.rows[bare].sum() + 1)) if n else 0.0
        self.rate = float((self.label * self.rows).sum() / self.rows.sum()) if n else 0.0
        self.knots, self.index = (np.array([0.0, 1.0]), np.array([0.0, 1.0])), None
        if calibrate:
            self.calibrate(self.left_out(np.arange(n)))

    def ready(self) -> "Model":
        """Builds the index where it is needed: it is not part of what is sent."""
        if self.index is None:
            of = np.repeat(np.arange(len(self.ids), dtype=np.int32), self.sizes)
            weight = self.times * self.factor[self.term]
            weight /= np.sqrt(np.bincount(of, weight**2, minlength=len(self.ids)))[of]
            self.index = BlockMaxIndex(self.ids, (of, self.term, weight), self.block, len(self.hashes))
        return self

    def left_out(self, numbers) -> list:
        """(example, vote of the others) for the given examples that have features; an example's own label must not tell which of its features matter."""
        ends, n, out = np.cumsum(self.sizes), len(self.ids), []
        filled = [i for i in numbers if self.sizes[i]]
        for lo in range(0, len(filled), BATCH):
            some, asked = filled[lo : lo + BATCH], []
            for i in some:
                own = slice(ends[i] - self.sizes[i], ends[i])
                t, y = self.term[own], int(self.label[i] > 0)
                w = self.times[own] * self.idf[t] * significance(chi_square(self.with_it[t] - 1, self.with_toxic[t] - y, n - 1, self.toxic - y))
                asked.append((t, w / np.linalg.norm(w)))
            out += [(int(i), self._vote(at, sim)) for i, (at, sim) in zip(some, self.ready().index.nearest(asked, self.k, np.array(some)))]
        return out

    def calibrate(self, votes: list) -> "Model":
        held = [(v, self.label[i], self.rows[i]) for i, v in votes]
        if len({y for _, y, _ in held}) == 2:
            self.knots = isotonic(held)
        return self

    def __getstate__(self):
        return self.__dict__ | {"index": None, "shared": None}

    def _vote(self, at, sim) -> float:
        power = sim**2 * self.rows[at]
        return (power @ self.label[at] + 0.05 * self.rate) / (power.sum() + 0.05)

    def score(self, texts: list) -> list:
        """(calibrated score, ids of the nearest examples, their similarities) of each text, given as its features and how often each occurs."""
        out: list = [(self.bare, [], [])] * len(texts)
        filled = [i for i, (t, _) in enumerate(texts) if len(t)]
        for lo in range(0, len(filled), BATCH):
            asked = []
            for i in filled[lo : lo + BATCH]:
                t, n = texts[i]
                w = (np.log(n).astype(np.float32) + np.float32(1)) * self.factor[t]
                asked.append((t, w / np.linalg.norm(w)))
            for i, (at, sim) in zip(filled[lo : lo + BATCH], self.ready().index.nearest(asked, self.k)):
                out[i] = float(np.interp(self._vote(at, sim), *self.knots)), self.ids[at].tolist(), sim.tolist()
        return out


def significance(chi2: np.ndarray) -> np.ndarray:
    """Factor of a feature's weight: above 0 for all, half of the full one at HALF_CHI2."""
    return LEAST_WEIGHT + chi2**2 / (chi2**2 + HALF_CHI2**2)


def isotonic(rows):
    """Knots (x, y) of the non-decreasing least-squares fit to weighted (x, y, weight)."""
    at: dict = {}
    for x, y, n in rows:
        sums = at.setdefault(round(x, 9), [0.0, 0.0])
        sums[0] += y * n
        sums[1] += n
    pools = []
    for x, (s, n) in sorted(at.items()):
        pools.append([x, x, s, n])
        while len(pools) > 1 and pools[-2][2] * pools[-1][3] >= pools[-1][2] * pools[-2][3]:
            lo, hi, s, m = pools.pop()
            pools[-1] = [pools[-1][0], hi, pools[-1][2] + s, pools[-1][3] + m]
    xs, ys = [], []
    for lo, hi, s, m in pools:
        xs += [lo, hi + 1e-12]
        ys += [s / m, s / m]
    return np.array(xs), np.array(ys)


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", folds: int = 5, per_class: int = PER_CLASS, doc_id: str = "doc_id", text: str = "text") -> Model:
    """Fits on the driver; what comes to it is bounded by the texts of `per_class` rows of each label, not by the data."""
    known = labels.select(F.col(doc_id).cast("long").alias("doc_id"), (F.col(label) > 0).cast("int").alias("y")).where("doc_id is not null and y is not null")
    known = known.where(~held_out(F.col("doc_id"), folds)).groupBy("doc_id").agg(F.max("y").alias("y"))
    total = {r.y: r.n for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    chosen = [r for y in total for r in known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class).collect()]
    spark = docs.sparkSession
    if not chosen:
        return Model([])
    few = spark.createDataFrame([(r.doc_id, r.y) for r in chosen], "doc_id long, y int")  # at most 2 * per_class rows

    def count(batches):
        fold = _fold_table()
        release_caches("toxicity")  # what earlier operators left goes before the first batch comes
        for batch in batches:
            for i, x in enumerate(chain.from_iterable(texts for _, _, texts in text_slices(batch.column(2), 4 << 20))):
                own, n = np.unique(np.concatenate([np.zeros(0, dtype=np.uint64), *(h for _, h in _features([x.translate(fold)]))]), return_counts=True)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, 1), batch.column(1).slice(i, 1), pa.array([own.astype("<u8").tobytes()], pa.binary()), pa.array([n.astype("<i4").tobytes()], pa.binary())], names=["doc_id", "y", "hashes", "n"])

    sample = pick(docs, doc_id=doc_id, text=text).join(F.broadcast(few), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text"))
    sample = written(sample, spark, "sample").repartition(8)
    got = sample.mapInArrow(count, "doc_id long, y int, hashes binary, n binary").toArrow()
    ids, y, hashes, times = (got.column(i).to_pylist() for i in range(4))
    used = Counter(y)
    del got
    examples = [(i, c, total[c] / used[c], np.frombuffer(h, dtype="<u8"), np.frombuffer(n, dtype="<i4")) for i, c, h, n in zip(ids, y, hashes, times)]
    del hashes, times
    model = Model(examples, calibrate=False)
    del examples
    release_caches("toxicity")  # the driver's memory is small, too
    return _calibrated(spark, model)


def _fetched(shared, token: str):
    """The model with its index, one in a worker process."""

    def make():
        made = pickle.loads(shared.value).ready()
        shared.__dict__.pop("_value", None)  # its bytes are not needed any more
        release_caches("toxicity")
        return made

    return worker_cache("toxicity", token, make)


def _calibrated(spark, model: Model) -> Model:
    """Calibration on leave-one-out votes, found by the executors (a row for each example comes back)."""
    shared, token = spark.sparkContext.broadcast(cloudpickle.dumps(model)), uuid.uuid4().hex

    def vote(batches):
        for batch in batches:
            votes = _fetched(shared, token).left_out(batch.column(0).to_pylist())
            yield pa.RecordBatch.from_arrays([pa.array([i for i, _ in votes], pa.int64()), pa.array([v for _, v in votes], pa.float64())], names=["id", "vote"])

    model.shared = shared, token  # workers that have it need not get it again
    return model.calibrate(sorted((r.id, r.vote) for r in spark.range(0, len(model.ids), 1, 8).mapInArrow(vote, "id long, vote double").collect()))


def score_toxicity(docs: DataFrame, model: Model, threshold: float = 0.5, doc_id: str = "doc_id", text: str = "text", carry: bool = False) -> DataFrame:
    """doc_id, score, predicted, evidence_ids and evidence_sims (the nearest examples, none for texts without a word of an example); with carry also the input row."""
    shared, token = model.shared or (docs.sparkSession.sparkContext.broadcast(cloudpickle.dumps(model)), uuid.uuid4().hex)
    knots = model.knots

    def run(batches):
        fold, fit = _fold_table(), _fetched(shared, token)
        fit.knots = knots
        known, done = worker_cache("toxicity words", token, lambda: Terms(fit.hashes)), {}
        for batch in batches:
            out = []
            for _, _, texts in text_slices(texts_of(batch, text), 1 << 20):
                keys = [xxhash.xxh3_128_digest(x) for x in texts]  # copies are scored once
                if len(done) > 5_000:
                    done.clear()
                new = {k: x for k, x in zip(keys, texts) if k not in done}
                done.update(zip(new, fit.score(known.counts([x.translate(fold) for x in new.values()]))))
                out += map(done.__getitem__, keys)
            score = np.clip([s for s, _, _ in out], 0, 1)
            yield passed(batch, [batch.column(0), pa.array(score, pa.float64()), pa.array((score >= threshold).astype(np.int32)), pa.array([i for _, i, _ in out], pa.list_(pa.int64())), pa.array([s for _, _, s in out], pa.list_(pa.float64()))], ["doc_id", "score", "predicted", "evidence_ids", "evidence_sims"])

    schema = carried("doc_id long, score double, predicted int, evidence_ids array<long>, evidence_sims array<double>", docs, carry)
    return pick(docs, carry, doc_id=doc_id, text=text).mapInArrow(run, schema)
