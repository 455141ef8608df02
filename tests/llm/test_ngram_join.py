"""The join against brute force over plain Python sets."""

import random
import re
from itertools import combinations

import numpy as np
import pytest

from cubeserve.llm import ngram_join as J

WORD = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, component_id string, set_id int"


def shingles(text, n=5):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])


def brute(docs, num=80, den=100):
    sets = {d: shingles(t) for d, t in docs}
    ids = sorted(sets)
    top = {d: d for d in ids}

    def root(d):
        while top[d] != d:
            d = top[d]
        return d

    links = set()
    for a, b in combinations(ids, 2):
        both = len(sets[a] & sets[b])
        if both and den * both >= num * (len(sets[a]) + len(sets[b]) - both):
            x, y = sorted((root(a), root(b)))
            top[y] = x
            if sets[a] != sets[b]:
                links.add(frozenset((sets[a], sets[b])))
    return {d: (len(sets[d]), root(d)) for d in ids}, len(links)


def edited(rng, words, share):
    return [f"x{rng.randrange(10**9)}" if rng.random() < share else w for w in words]


def corpus(seed=5):
    rng = random.Random(seed)
    fresh = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    out = []
    base = fresh(200)
    out += [base] + [edited(rng, base, 0.018) for _ in range(40)]  # near the base, mostly not near each other
    miss = fresh(150)
    out += [edited(rng, miss, 0.05) for _ in range(30)]  # shared segments, mostly too different
    chain = fresh(120)
    for _ in range(25):  # each near the one before
        chain = chain[:]
        chain[rng.randrange(120)] = f"c{rng.randrange(10**9)}"
        out.append(chain)
    passage = fresh(60)
    out += [fresh(rng.randrange(20, 90)) + passage + fresh(rng.randrange(20, 90)) for _ in range(40)]
    line = fresh(12)
    out += [fresh(rng.randrange(1, 6)) + line for _ in range(20)]
    out += [fresh(n) for n in (1, 2, 3, 4, 5, 6, 7, 8, 9)]
    out += [out[0]] * 12 + [["one", "two"]] * 3 + [["a"] * 9, ["a"] * 10, ["a", "a"]]
    small = fresh(13)
    out += [small, small[:-1], small + fresh(1), small[1:], small[:9], small[:10]]
    texts = [" ".join(w) for w in out]
    texts += [None, "", " \t\n", " ", "ÄÖ äö ÄÖ", "AbC dEf gHi JKL mno", "abc\tdef  ghi\njkl mno"]
    rng.shuffle(texts)
    return list(enumerate(texts))


@pytest.mark.parametrize("every", [False, True])
def test_equals_brute_force(spark, every):
    docs = corpus()
    want, n_links = brute(docs)
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in docs], SCHEMA).repartition(5)
    classes, links = J.jaccard_join(df, every_link=every)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in classes.collect()}
    assert got == want
    if every:
        assert links.count() == n_links


def test_blocks_of_large_tiles(spark, monkeypatch):
    """Tiles cut into small blocks, and no pivots, lose nothing."""
    monkeypatch.setattr(J, "MEMBERS", 4)
    docs = corpus(9)
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in docs], SCHEMA).repartition(3)
    classes, _ = J.jaccard_join(df, pivot_rounds=0)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in classes.collect()} == brute(docs)[0]


def test_asked_sets_by_shuffle(spark, monkeypatch):
    monkeypatch.setattr(J, "BROADCAST_ROWS", 0)
    docs = corpus(11)[:120]
    df = spark.createDataFrame([(d, t, "x", 1) for d, t in docs], SCHEMA)
    classes, _ = J.jaccard_join(df)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in classes.collect()} == brute(docs)[0]


def test_nulls_repeats_and_empty(spark):
    df = spark.createDataFrame([(None, "a b c d e f", "x", 1), (1, "a b c d e f", "x", 1), (1, "a b c d e f", "x", 1), (2, None, "x", 1), (3, "", "x", 1)], SCHEMA)
    rows = sorted(J.jaccard_join(df)[0].select("doc_id", "n_shingles", "component_id").collect(), key=str)
    assert sorted(map(tuple, rows), key=str) == sorted([(None, 2, None), (1, 2, 1), (1, 2, 1), (2, 0, 2), (3, 0, 3)], key=str)
    classes, links = J.jaccard_join(df.limit(0))
    assert classes.count() == 0 and links.count() == 0


def test_chunks_of_few_words():
    for texts in ([b"a b"], [b""], [], [b"a", b"b c", b""], [b"a b c d", b""]):
        elements, edges = J.shingle_sets(texts, 5)
        assert np.diff(edges).tolist() == [int(bool(t.split())) for t in texts] and len(elements) == edges[-1]


@pytest.mark.parametrize("num", [50, 80, 95])
def test_similar_sets_share_a_tile(num):
    """Every pair at the threshold meets in a tile that both keep."""
    rng = np.random.default_rng(1)
    bands = J.Bands(num, 100)
    for _ in range(400):
        n = int(rng.integers(1, 200))
        a = rng.integers(0, 2**63, n, dtype=np.int64).astype(np.uint64)
        most = int(bands.differ(np.int64(n), np.int64(n)))
        out = int(rng.integers(0, most // 2 + 1))
        b = np.concatenate((a[out:], rng.integers(0, 2**63, int(rng.integers(0, most - out + 1)), dtype=np.int64).astype(np.uint64)))
        a, b = np.unique(a), np.unique(b)
        if not J.linked(a, b, num, 100) or len(a) == len(b) and (a == b).all():
            continue
        tiles, owners, (number, _, _) = J.signatures(np.concatenate((a, b)), np.array([0, len(a), len(a) + len(b)]), bands)
        assert set(tiles[number[owners] == 0].tolist()) & set(tiles[number[owners] == 1].tolist())
        assert J.possible(len(a), len(b), J.signature_map(a), J.signature_map(b), num, 100)


def test_components_by_driver_and_by_rounds(spark, monkeypatch):
    """Few links take a few jobs, however long the chains; both ways give the same labels."""
    rng = random.Random(3)
    links = [(i, i + 1) for i in range(-40, 40)] + [(rng.randrange(10**6, 10**6 + 300), rng.randrange(10**6, 10**6 + 300)) for _ in range(200)]
    rng.shuffle(links)
    top = {x: x for pair in links for x in pair}
    for _ in top:
        for a, b in links:
            top[a] = top[b] = min(top[a], top[b])
    df = spark.createDataFrame(links, "a long, b long")
    jobs = lambda: len(spark.sparkContext.statusTracker().getJobIdsForGroup("components"))
    spark.sparkContext.setJobGroup("components", "")
    got = J.components(df)
    assert jobs() <= 8
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert {r.node: r.label for r in got.collect()} == top
    assert J.components(df.limit(0)).collect() == []
    monkeypatch.setattr(J, "DRIVER_LINKS", 0)
    assert {r.node: r.label for r in J.components(df).collect()} == top


def test_rounds_of_many_links(spark, monkeypatch):
    monkeypatch.setattr(J, "DRIVER_LINKS", 0)
    docs = corpus(4)
    classes, _ = J.jaccard_join(spark.createDataFrame([(d, t, "x", 1) for d, t in docs], SCHEMA).repartition(3))
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in classes.collect()} == brute(docs)[0]


def test_packed_tiles(spark):
    """A blob gives back what went in, at less than 8 bytes a tile and 13 an entry, which ids and numbers sent for each would take."""
    rng = np.random.default_rng(1)
    for wide in (False, True):
        ids = np.sort(rng.integers(0, 2**64, 300, dtype=np.uint64)).repeat(2)
        margin, band = rng.integers(-5, 200_000 if wide else 60, 600).astype(np.int64), rng.integers(0, 60, 600)
        owners = np.sort(rng.integers(0, 600, 2000))
        key = rng.integers(0, 2**48, 2000, dtype=np.uint64)
        blob = J.packed(key, owners, ids, margin, band)
        (i, m, b), k, o = J.unpacked(blob)
        assert (k == key).all() and (i[o] == ids[owners]).all() and (m[o] == margin[owners]).all() and (b[o] == band[owners]).all()
        assert len(i) == len(set(owners.tolist()))
        assert len(blob) < (0.85 if not wide else 0.95) * (8 * len(key) + 13 * len(i))
