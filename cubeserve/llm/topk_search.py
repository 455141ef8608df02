"""Exact top-k inner-product search with norm buckets.

Vectors are dealt out by length, so that a task holds buckets of similar norms, and its buckets are visited from the
longest down. A query's k-th best score so far, divided by its norm and the bucket's greatest norm, is the cosine
that a bucket's vectors must reach: above 1 the bucket is passed over; when it is high, only vectors whose focus
coordinate (the query's largest) lies in the range that this cosine allows are looked at; otherwise only those long
enough. The survivors' products are computed exactly. A first look at the longest vectors of all gives every
query a true lower bound, which all tasks start from.

The queries are a stated set, handled in blocks of bounded size that meet all vectors one block at a time.

Defined cases: vectors that are null, or hold null or non-finite components, take no part; only vectors of equal
dimension are compared; with fewer than k candidates all are returned; ties go to the smaller id; rows that carry
the query's id are its own; each of several query rows of one id is ranked; a null id takes no part; other
columns are ignored.
"""

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from .common import pick

#: Bytes of one block of queries, vectors in a bucket, vectors of the first look, cosine from which coordinates prune.
QUERY_BYTES, BUCKET, SEEDS, COORDINATE_FROM = 32 << 20, 1024, 512, 0.7


def quantised(x: Column, scale: int = 256) -> Column:
    return F.transform(x, lambda v: F.floor(v.cast("double") * scale).cast("double"))


def _usable(x: Column) -> Column:
    return x.isNotNull() & F.forall(x, lambda v: F.coalesce(~F.isnan(v) & (F.abs(v) < float("inf")), F.lit(False)))


def products(vectors: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Integer inner products of whole-number rows; doubles while they hold them exactly, else Python integers."""
    if len(vectors) and np.abs(vectors).max(initial=0) * np.abs(query).max(initial=0) * max(1, len(query)) >= 2**53:
        low, high = -(2**63), 2**63 - 1
        return np.array([min(high, max(low, sum(int(a) * int(b) for a, b in zip(v, query)))) for v in vectors], dtype=object)
    return vectors @ query


def probe(buckets, ids: np.ndarray, queries: np.ndarray, floor: np.ndarray, k: int):
    """Best (score, id) lists of each query over buckets [(ids, vectors, norms)], sorted by descending norms within.

    floor: a score that k candidates are known to reach, or -inf.
    """
    norms = np.linalg.norm(queries, axis=1)
    best = [[] for _ in ids]
    for own, vectors, lengths in sorted(buckets, key=lambda b: -b[2][0]):
        unit = vectors / np.where(lengths > 0, lengths, 1)[:, None]
        for j in range(len(ids)):
            least = max(floor[j], best[j][k - 1][0]) if len(best[j]) >= k else floor[j]
            slack = 1e-9 * (1 + abs(least)) if np.isfinite(least) else 0
            reach = norms[j] * lengths[0]
            if reach < least - slack:
                continue
            take = len(own)
            if least > 0 and norms[j] > 0:  # long enough by their norm
                take = int(np.searchsorted(-lengths, -(least - slack) / norms[j], side="right"))
            at = np.arange(take)
            cosine = (least - slack) / reach if reach > 0 else 0
            if cosine >= COORDINATE_FROM:
                focus = int(np.argmax(np.abs(queries[j])))
                c = queries[j, focus] / norms[j]
                spread = np.sqrt(max(0.0, 1 - min(1.0, cosine) ** 2) * max(0.0, 1 - c * c)) + 1e-9
                # a unit vector with at least this cosine keeps its coordinate above c * cosine - spread (seen in the direction of c)
                at = at[unit[:take, focus] * np.sign(c) >= abs(c) * cosine - spread]
            at = at[own[at] != ids[j]]
            if not len(at):
                continue
            score = products(vectors[at], queries[j])
            if np.isfinite(least):
                keep = score >= least - slack  # a double may lie above the whole number it stands for
                at, score = at[keep], score[keep]
            if len(at) > 4 * k and score.dtype != object:
                cut = np.partition(score, len(score) - k)[len(score) - k]
                at, score = at[score >= cut], score[score >= cut]
            best[j] = sorted([*best[j], *((int(s), int(v)) for s, v in zip(score, own[at]))], key=lambda x: (-x[0], x[1]))[:k]
    return best


def exact_top_k(vectors: DataFrame, is_query: Column, k: int = 5, scale: int = 256, vec_id: str = "vec_id", embedding: str = "embedding", query_bytes: int = QUERY_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score of the k candidates of greatest integer inner product for each query row."""
    spark = vectors.sparkSession
    rows = pick(vectors, vec_id=vec_id, embedding=embedding)
    rows = rows.where(F.col("vec_id").isNotNull() & _usable(F.col("embedding"))).select("vec_id", F.size("embedding").alias("dim"), quantised(F.col("embedding"), scale).alias("q"))
    rows = rows.withColumn("norm", F.sqrt(F.aggregate("q", F.lit(0.0), lambda a, v: a + v * v)))
    chosen = pick(vectors.where(is_query), vec_id=vec_id, embedding=embedding).where(F.col("vec_id").isNotNull() & _usable(F.col("embedding"))).select("vec_id", F.size("embedding").alias("dim"), quantised(F.col("embedding"), scale).alias("q"))
    blocks = max(1, -(-(chosen.agg(F.coalesce(F.sum((F.col("dim") + 2) * 8), F.lit(0))).first()[0]) // query_bytes))
    dealt = rows.repartitionByRange("dim", "norm", "vec_id")
    out = None
    for b in range(blocks):
        queries = chosen.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).collect()
        by_dim = {}
        for q in queries:
            by_dim.setdefault(q.dim, []).append(q)
        sets = {}
        for dim, qs in by_dim.items():
            ids, matrix = np.array([q.vec_id for q in qs], dtype=np.int64), np.array([q.q for q in qs], dtype=np.float64).reshape(len(qs), dim)
            longest = rows.where(F.col("dim") == dim).orderBy(F.desc("norm"), "vec_id").limit(SEEDS).collect()
            floor = np.full(len(qs), -np.inf)
            if len(longest) > k:
                first = probe([(np.array([r.vec_id for r in longest], dtype=np.int64), np.array([r.q for r in longest]).reshape(-1, dim), np.array([r.norm for r in longest]))], ids, matrix, floor, k)
                floor = np.array([x[k - 1][0] if len(x) >= k else -np.inf for x in first], dtype=np.float64)
            sets[dim] = ids, matrix, floor
        shared = spark.sparkContext.broadcast(sets)

        def search(batches, shared=shared, b=b):
            held: dict = {}
            for batch in batches:
                dims = batch.column(1).to_numpy()
                ids, norms = batch.column(0).to_numpy(), batch.column(3).to_numpy()
                flat, edges = batch.column(2).values.to_numpy(zero_copy_only=False), batch.column(2).offsets.to_numpy()
                for dim in set(dims.tolist()) & shared.value.keys():
                    at = np.flatnonzero(dims == dim)
                    at = at[np.lexsort((ids[at], -norms[at]))]
                    matrix = flat[(edges[at][:, None] + np.arange(dim)).ravel()].reshape(len(at), dim) if dim else np.zeros((len(at), 0))
                    buckets = [(ids[at[i : i + BUCKET]], matrix[i : i + BUCKET], norms[at[i : i + BUCKET]]) for i in range(0, len(at), BUCKET)]
                    own, queries, floor = shared.value[dim]
                    raised = held.setdefault(dim, ([[] for _ in own], floor.copy()))
                    for j, found in enumerate(probe(buckets, own, queries, raised[1], k)):
                        raised[0][j] = best = sorted(raised[0][j] + found, key=lambda x: (-x[0], x[1]))[:k]
                        if len(best) == k:
                            raised[1][j] = max(raised[1][j], best[-1][0])
            found = [(b << 40 | dim << 24 | j, int(shared.value[dim][0][j]), v, s) for dim, (lists, _) in held.items() for j, x in enumerate(lists) for s, v in x]
            yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], pa.int64()) for i in range(4)], names=["number", "query_id", "vec_id", "score"])

        part = dealt.select("vec_id", "dim", "q", "norm").mapInArrow(search, "number long, query_id long, vec_id long, score long")
        out = part if out is None else out.union(part)
    order = Window.partitionBy("number").orderBy(F.desc("score"), "vec_id")
    return out.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
