"""Each operator against brute force, libraries, or a round trip; the defined edge cases."""

import base64
import collections
import hashlib
import math
import random
import re
import sys
import time
import zlib
from collections import Counter

import numpy as np
from cubeserve import _tokenizer_assets as P
import pyarrow.parquet as pq
import pytest
import regex
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from cubeserve.llm import byte_bpe, chat_format, decontaminate, lm_scoring, queries, secrets, token_counts, topk_search, toxicity, wrapper_induction as W

SF = "/root/testdata/sf0.01"
DOCS = "doc_id long, text string, n_tokens string, score string, row string"
ODD = [None, "", " ", "\x00\x01", "a" * 3000, "é" * 500, "<|endoftext|> x", " wide　space\x1c", "😀😀 ok", "tab\there\r\n\n  end  ", "it's we'll I'M", "x" * 50 + " y" * 400]


def odd(spark):
    rows = [(i, t, "clash", "clash", "clash") for i, t in enumerate(ODD)] + [(None, "no id", "c", "c", "c"), (3, "same id", "c", "c", "c"), (3, "same id", "c", "c", "c")]
    return spark.createDataFrame(rows, DOCS), [(r[0], r[1]) for r in rows]


def sha(x):
    return hashlib.sha256(x).hexdigest()


def documents():
    return pq.read_table(f"{SF}/documents.parquet").to_pylist()


def encoding():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_token_counts(spark):
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    n = lambda t: len(tok.encode(t or "", add_special_tokens=False).ids)
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in queries.op9_token_counts(spark, SF).collect()}
    assert got == {d["doc_id"]: (len((d["text"] or "").encode()), n(d["text"]), n(d["text"]) > 1024) for d in documents()}
    df, rows = odd(spark)
    for size, cache in ((1 << 16, 10**6), (0, 3), (4, 0)):
        out = token_counts.count_tokens(df, P.path("byte_bpe_50k.json"), P.PATTERN, table_size=size, cache_size=cache).collect()
        assert Counter((r.doc_id, r.n_tokens) for r in out) == Counter((i, n(t)) for i, t in rows)
    assert token_counts.count_tokens(df.limit(0), P.path("byte_bpe_50k.json"), P.PATTERN).count() == 0


def test_byte_bpe(spark):
    enc = encoding()
    want = lambda t: (lambda ids: (len(ids), sha(np.array(ids, dtype="<u4").tobytes()), sha((t or "").encode())))(enc.encode_ordinary(t or ""))
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in queries.op10_byte_level_bpe(spark, SF).collect()}
    assert got == {d["doc_id"]: want(d["text"]) for d in documents()}
    df, rows = odd(spark)
    coded = byte_bpe.encode_texts(df, P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    assert Counter((r.doc_id, r.n_tokens, sha(bytes(r.ids))) for r in coded.collect()) == Counter((i, *want(t)[:2]) for i, t in rows)
    back = byte_bpe.decode_ids(coded, P.path("byte_bpe_50k.tiktoken")).collect()
    assert Counter((r.doc_id, bytes(r.decoded)) for r in back) == Counter((i, (t or "").encode()) for i, t in rows)


def test_bpe_recursion_restarts(monkeypatch):
    """With room for a few steps only, long words still come out as the library has them."""
    monkeypatch.setattr(byte_bpe, "STEP_ROWS", 2000)
    engine = byte_bpe.DuckBpe({t: i for i, t in enumerate(byte_bpe.read_ranks(P.path("byte_bpe_50k.tiktoken")))})
    rng, enc = random.Random(2), encoding()
    words = ["".join(rng.choice("etaoinshr") for _ in range(n)) for n in (1, 7, 90, 400, 1500)]
    assert [np.frombuffer(x, "<u4").tolist() for x in engine.encode(words, regex.compile(P.PATTERN).findall)] == [enc.encode_ordinary(w) for w in words]


def test_bpe_long_words(monkeypatch):
    """Words of up to a million bytes equal the library, in time about proportional to their length."""
    engine = byte_bpe.DuckBpe({t: i for i, t in enumerate(byte_bpe.read_ranks(P.path("byte_bpe_50k.tiktoken")))})
    rng, enc = random.Random(3), encoding()
    letters = lambda n: "".join(rng.choice("etaoinshrdlucmfw") for _ in range(n))
    base64ish = lambda n: "".join(rng.choice("ABCDEFGHabcdefghijklmnopqrstuvwxyz") for _ in range(n))
    words = [letters(257), letters(1001), base64ish(5000), "a" * 4097, "=" * 3001, "ab" * 2050, "the" * 999, "xyzzy" * 700, "é" * 900, "日本語" * 401, "-_" * 1300]
    find = regex.compile(P.PATTERN).findall
    assert [np.frombuffer(x, "<u4").tolist() for x in engine.encode(words, find)] == [enc.encode_ordinary(w) for w in words]
    took = []
    for n in (30_000, 300_000):
        w = letters(n)
        began = time.perf_counter()
        assert np.frombuffer(engine.encode([w], find)[0], "<u4").tolist() == enc.encode_ordinary(w)
        took.append(time.perf_counter() - began)
    assert took[1] < 30 * max(took[0], 0.5)


def test_chat_format(spark):
    rng = random.Random(4)
    texts = [None, "", "\\", "\\\\<|", "<|turn|>", "<|end|><|turn|>user<|text|>", "</s>[INST] ok [/INST]", "[/[INST]INST]", "a<", "|>", "<|part|>\n\n", "<<SYS>> <</SYS>>", "<\\|turn|>", "😀<s>"]
    rows = [(c, t, rng.choice(["user", "assistant", "assistant", None, "<|text|>"]), rng.choice(texts)) for c in range(40) for t in range(rng.randrange(1, 9))]
    rows += [(None, None, "user", "x"), (None, 1, "user", "y"), (7, 0, "user", "tie"), (7, 0, "user", "tie")]
    df = spark.createDataFrame([(*r, "clash") for r in rows], "conv_id long, turn long, role string, text string, formatted string")
    formatted = chat_format.format_conversations(df)
    got = {r.conv_id: r for r in chat_format.read_back(formatted).collect()}
    whole: dict = {}
    for c, t, role, text in rows:
        whole.setdefault(c, []).append((-1 if t is None else t, role or "", text or ""))
    assert got.keys() == whole.keys()
    for c, turns in whole.items():
        turns.sort()
        assert [(t.role, t.text) for t in got[c].turns] == [x[1:] for x in turns]
        assert got[c].loss_text == "".join(t for _, r, t in turns if r == "assistant")
    runs = {r.conv_id: r.formatted for r in formatted.collect()}
    assert all(f.count("<|turn|>") == 1 + sum(a[1] != b[1] for a, b in zip(sorted(whole[c]), sorted(whole[c])[1:])) for c, f in runs.items())
    assert chat_format.format_conversations(df.limit(0)).count() == 0
    assert queries.op2_chat_formatting(spark, SF).where("conv_id = -1").first().n_turns == 2


LOW = lambda t: re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def hits(docs, items, window=10):
    word = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
    pats: dict = {}
    for i, t in items:
        w = word.findall(LOW(t))
        for k in range(max(1, len(w) - window + 1) if w else 0):
            pats.setdefault(tuple(w[k : k + window]), set()).add(str(i))
    out = []
    for d, t in docs:
        w, hit, found = word.findall(LOW(t)), set(), set()
        for n in {len(p) for p in pats}:
            for k in range(len(w) - n + 1):
                if (p := tuple(w[k : k + n])) in pats:
                    hit.update(range(k, k + n))
                    found |= pats[p]
        out.append((d, len(w), len(hit), ",".join(sorted(found))))
    return Counter(out)


@pytest.mark.parametrize("shard", [decontaminate.SHARD_BYTES, 200])
def test_decontamination(spark, shard):
    rng = random.Random(1)
    fresh = lambda n: " ".join(rng.choice("abcdefg") + str(rng.randrange(30)) for _ in range(n))
    items = [(i, fresh(rng.choice([1, 2, 9, 10, 11, 25]))) for i in range(30)] + [(30, None), (31, "!!"), (5, fresh(12)), (None, "zz")]
    docs = [(i, ", ".join([fresh(rng.randrange(40)), (items[rng.randrange(30)][1] or "").upper(), fresh(9)])) for i in range(60)] + [(60, None), (61, ""), (1, "É Ü")]
    b = spark.createDataFrame(items, "item_id long, text string")
    df = spark.createDataFrame([(d, t, "c", "c", "c") for d, t in docs], DOCS)
    got = decontaminate.find_benchmark_passages(df, b, shard_bytes=shard, carry=True).collect()
    assert Counter((r.doc_id, r.n_words, r.n_hit, ",".join(r["items"])) for r in got) == hits(docs, items[:-1])
    for r in got:  # spans are in the original text, and hold as many words as were hit
        assert sum(len(re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", LOW(r.row.text[s.start : s.end]))) for s in r.spans) == r.n_hit
    assert all(r.n_hit == 0 for r in decontaminate.find_benchmark_passages(df, b.limit(0)).collect())
    assert decontaminate.find_benchmark_passages(df.limit(0), b).count() == 0


BASE = [("assign", re.compile("(password|passwd|secret|token|api_?key)[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)", re.I | re.A), 2, 6), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile("[0-9a-f]+"), 0, 24)]


def base_spans(t):
    out = [(m.start(), i, m.end(), k) for i, (k, p, g, least) in enumerate(BASE) for m in p.finditer(t or "") if len(m[g]) >= least]
    return [f"{k}:{a}:{b}" for a, _, b, k in sorted(out)]


def test_decontamination_without_item_id(spark):
    """Windows of an item without id hit as others do; only its id is missing."""
    docs = spark.createDataFrame([(1, "so one two three it goes"), (2, "clean")], "doc_id long, text string")
    bench = spark.createDataFrame([(None, "One two three"), (None, None), ("a", "it goes")], "item_id string, text string")
    for shard in (1 << 20, 4):
        got = {r.doc_id: (r.n_hit, r["items"]) for r in decontaminate.find_benchmark_passages(docs, bench, shard_bytes=shard).collect()}
        assert got == {1: (5, ["a"]), 2: (0, [])}


def test_secret_scans(spark):
    key, weak = "AKIA" + "Q7" * 8, "wJalrXUtnFEMI0K7MDENGbPx"
    texts = [None, "", "\x01password=abcdef\x02", "PassWord: 'abc", "token=secret=abcdef123", "password:token:abcdefgh", f"😀 {key} and secret = {'ab' * 20}", "f" * 23, "f" * 24, "AKIAKIAKIAKIAKIAKIA", f"account_id: kate {weak}", weak, f"see https://example.org/x {weak}", f"client_id=joe https://db.example.org:5432/a " + "z " * 400 + weak, "api-key=abcdefg apikey=\"abcdefg\"", "secret=secret=secret=aaaaaa"] + [d["text"] for d in documents()[:150]]
    df = spark.createDataFrame([(i, t, "c", "c", "c") for i, t in enumerate(texts)] + [(None, texts[6], "c", "c", "c"), (6, texts[6], "c", "c", "c")], DOCS)
    found = secrets.find_secrets(df).select("doc_id", secrets.described(F.col("base")).alias("base"), secrets.described(F.array_sort(F.concat("base", "linked"))).alias("all")).collect()
    assert len(found) == len(texts) + 2
    for r in found:
        t = texts[6 if r.doc_id is None else r.doc_id]
        want = base_spans(t)
        assert [s for s in r.base.split(",") if s] == want and set(want) <= set(r["all"].split(",")) | {""}
    by = {r.doc_id: r["all"] for r in found}
    assert "weak_secret" in by[10] and "weak_id" in by[10]  # complementary parts in one scope
    assert by[11] == by[12] == by[13] == ""  # alone, only with an endpoint, or too far apart
    clean = {r.doc_id: r.text for r in secrets.redact_secrets(df).collect()}
    assert clean[6].startswith("😀 [SECRET] and [SECRET]") and clean[0] is None and weak not in clean[10] and clean[11] == weak
    assert secrets.find_secrets(df.limit(0)).count() == 0


def test_top_k(spark):
    rng = np.random.default_rng(3)
    rows = [(i, (rng.normal(size=8) * rng.choice([0.01, 1, 30])).tolist()) for i in range(300)]
    rows += [(300 + i, rows[0][1]) for i in range(7)] + [(400, None), (401, [1.0, None] + [0.0] * 6), (402, [float("nan")] * 8), (403, [float("inf")] * 8), (404, [0.0] * 8), (405, [1.0, 2.0]), (450, [3.0, 1.0]), (None, [1.0] * 8), (406, []), (500, [1e30] * 8)]
    df = spark.createDataFrame([(i, v, "c") for i, v in rows], "vec_id long, embedding array<double>, rank string").repartition(4)
    ok = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    want = set()
    for i, q in (x for x in ok if x[0] % 50 == 0):
        scores = sorted(((-max(-(2**63), min(2**63 - 1, sum(a * b for a, b in zip(q, v)))), j) for j, v in ok if j != i and len(v) == len(q)))[:5]
        want |= {(i, r + 1, j, -s) for r, (s, j) in enumerate(scores)}
    for size in (topk_search.QUERY_BYTES, 300):
        got = topk_search.exact_top_k(df, F.col("vec_id") % 50 == 0, query_bytes=size).collect()
        assert {(r.query_id, r["rank"], r.vec_id, r.score) for r in got} == want and len(got) == len(want)
    assert topk_search.exact_top_k(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0


def test_coordinate_pruning_is_exact(monkeypatch):
    """Few, long and clustered vectors, where the cosine threshold is high and coordinates prune."""
    rng = np.random.default_rng(5)
    monkeypatch.setattr(topk_search, "COORDINATE_FROM", 0.2)
    centre = rng.normal(size=6) * 500
    vectors = np.floor(np.concatenate((centre + rng.normal(size=(200, 6)) * 40, rng.normal(size=(800, 6)) * 700)))
    norms = np.linalg.norm(vectors, axis=1)
    order = np.argsort(-norms)
    vectors, norms = vectors[order], norms[order]
    ids = np.arange(1000)
    got = topk_search.probe([(ids[i : i + 100], vectors[i : i + 100], norms[i : i + 100]) for i in range(0, 1000, 100)], ids[:50], vectors[:50], np.full(50, -np.inf), 5)
    for j in range(50):
        s = vectors @ vectors[j]
        assert got[j] == sorted(((int(s[i]), i) for i in range(1000) if i != j), key=lambda x: (-x[0], x[1]))[:5]


def test_lm_scoring(spark):
    docs = documents()[:300] + [{"doc_id": 10**6, "text": None}, {"doc_id": 10**6 + 1, "text": "Zzz unknownword"}]
    df = spark.createDataFrame([(d["doc_id"], d["text"], "c", "c", "c") for d in docs], DOCS)
    tokens = {d["doc_id"]: re.findall("[^\x20\x09-\x0d]+", LOW(d["text"])) + ["\n"] for d in docs}
    out = lambda i: zlib.crc32(str(i).encode()) % 10 == 0
    c = Counter(w for i, ws in tokens.items() if not out(i) for w in ws)
    n, v = sum(c.values()), len(c)
    for head in (1 << 17, 300):  # the second leaves most words to the join
        got = {r.doc_id: r for r in lm_scoring.score_texts(df, head=head, steps=6).collect()}
        assert len(got) == len(docs)
        for i, ws in tokens.items():
            r = got[i]
            assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (out(i), len(ws), sum(c[w] > 0 for w in ws), n)
            assert r.base_score == pytest.approx(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws), rel=1e-9)
        held = [r for r in got.values() if r.held_out]
        assert sum(r.score for r in held) > sum(r.base_score for r in held)
    empty = lm_scoring.score_texts(df.limit(0))
    assert empty.count() == 0


def test_lm_adds_up_to_one():
    rng = np.random.default_rng(0)
    w = rng.normal(size=(lm_scoring.FEATURES, lm_scoring.CLASSES)).astype(np.float32)
    p = np.exp(lm_scoring.class_log_probs(w, np.arange(20), np.arange(20)[::-1].copy()))
    assert np.allclose(p.sum(axis=1), 1, atol=1e-4)
    n = np.sort(rng.integers(1, 50, 400))[::-1]
    endings = rng.integers(lm_scoring.SINGLE, lm_scoring.CLASSES, 400).astype(np.int32)
    stats = {int(k): (int(n[endings == k].sum()), int((n[endings == k] == 1).sum())) for k in set(endings)}
    lex = lm_scoring.Lexicon(np.arange(400), endings, n, int(n.sum()), 400, stats)
    inside = 10 ** lex.word_log10()
    for k in set(lex.classes[lex.classes >= lm_scoring.SINGLE]):
        assert inside[lex.classes == k].sum() + lex.unknown[k] == pytest.approx(1)


def test_many_spans_and_turns(spark):
    """Texts of thousands of secrets and conversations of thousands of turns come out whole."""
    text = " ".join(f"{i:030x}" for i in range(5000))
    found = secrets.find_secrets(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert [(s.start, s.end) for s in found.base] == [m.span() for m in re.finditer("[0-9a-f]+", text)]
    turns = spark.range(5001).selectExpr("1L AS conv_id", "id AS turn", "if(id % 2 = 0, 'user', 'assistant') AS role", "concat('say ', id) AS text")
    back = chat_format.read_back(chat_format.format_conversations(turns)).first()
    assert len(back.turns) == 5001 and back.loss_text == "".join(f"say {i}" for i in range(1, 5001, 2))


def test_toxicity(spark):
    got = {r.doc_id: r for r in queries.op7_toxicity(spark, SF).collect()}
    labels = {r["doc_id"]: r["toxic"] for r in pq.read_table(f"{SF}/labels.parquet").to_pylist()}
    assert len(got) == len(documents()) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in got.values())
    pairs = [(got[i].predicted, y) for i, y in labels.items() if i in got]
    assert sum(p == y for p, y in pairs) / len(pairs) > 0.93 and sum(p > y for p, y in pairs) == 0


def test_block_max_equals_all_pairs():
    rng = np.random.default_rng(1)
    dense = rng.random((500, 30)) * (rng.random((500, 30)) < 0.2)
    dense = np.round(dense, 1)
    norm = np.linalg.norm(dense, axis=1, keepdims=True)
    dense = np.divide(dense, norm, out=np.zeros_like(dense), where=norm > 0)
    asked = range(0, 500, 7)
    for lists in (0, 11, 2048):  # none, some or all of the lists dense
        with pytest.MonkeyPatch.context() as m:
            m.setattr(toxicity.BlockMaxIndex, "DENSE", lists)
            index = toxicity.BlockMaxIndex(np.arange(500), dense, 16)
        assert (index.column >= 0).sum() == min(lists, 30)
        for leave in (None, np.array(asked)):
            got = index.nearest([(np.flatnonzero(dense[q]), dense[q, np.flatnonzero(dense[q])]) for q in asked], 9, leave)
            for q, (at, sim) in zip(asked, got):
                s = np.round(dense @ dense[q], 12)
                if leave is not None:
                    s[q] = 0
                want = [i for i in np.lexsort((np.arange(500), -s)) if s[i] > 0][:9]
                assert at.tolist() == want and np.allclose(sim, s[want])


def test_toxicity_equals_all_cosines():
    """On real texts: neighbours, their cosines and the votes equal those of all cosines over plain dictionaries."""
    labels = {r["doc_id"]: r["toxic"] for r in pq.read_table(f"{SF}/labels.parquet").to_pylist()}
    fold = decontaminate._fold_table()

    def bag(text):
        own = collections.Counter()
        for w in (text or "").encode().translate(fold).split():
            own.update(toxicity.feature_hashes(w))
        return own

    known = [(r["doc_id"], labels[r["doc_id"]], bag(r["text"])) for r in documents() if r["doc_id"] in labels][:160]
    train, asked = known[:120], known
    model = toxicity.Model([(i, y, 1.0, np.array(list(b), dtype=np.uint64), np.array(list(b.values()))) for i, y, b in train])
    factor = dict(zip(model.hashes.tolist(), model.factor.tolist()))

    def unit(b):
        w = {h: (1 + math.log(n)) * factor[h] for h, n in b.items() if h in factor}
        size = math.sqrt(sum(x * x for x in w.values()))
        return {h: x / size for h, x in w.items()}

    vectors = [(i, y, unit(b)) for i, y, b in train]
    terms = toxicity.Terms(model.hashes)
    texts = {r["doc_id"]: (r["text"] or "").encode().translate(fold) for r in documents()}
    got = model.score(terms.counts([texts[i] for i, _, _ in asked]))
    for (i, _, b), (score, ids, sims) in zip(asked, got):
        v = unit(b)
        all_ = sorted(((sum(x * w.get(h, 0) for h, x in v.items()), j, y) for j, y, w in vectors), key=lambda r: (-round(r[0], 9), r[1]))
        near = [r for r in all_ if r[0] > 0][: toxicity.NEIGHBOURS]
        assert [round(s, 5) for s in sims] == pytest.approx([r[0] for r in near], abs=2e-5)
        vote = (sum(r[0] ** 2 * r[2] for r in near) + 0.05 * model.rate) / (sum(r[0] ** 2 for r in near) + 0.05)
        assert score == pytest.approx(float(np.interp(vote, *model.knots)) if v else model.bare, abs=2e-2)
        if len(near) > 1 and near[0][0] - near[1][0] > 1e-4:
            assert ids[0] == near[0][1]


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(i, f"good words {i}" if i % 2 else f"nasty slur{i % 3} {i}", "c", "c", "c") for i in range(60)] + [(None, None, "c", "c", "c"), (99, "", "c", "c", "c")], DOCS)
    labels = spark.createDataFrame([(i, 1 - i % 2) for i in range(60)] + [(3, None), (None, 1), (4, 1)], "doc_id long, toxic int")
    model = toxicity.train(docs, labels)
    rows = toxicity.score_toxicity(docs, model, carry=True).collect()
    assert len(rows) == 62 and all(r.predicted == 1 - r.doc_id % 2 for r in rows if r.doc_id is not None and r.doc_id < 60)
    assert any(r.evidence_ids for r in rows) and rows[0].row.n_tokens == "c"
    none = toxicity.train(docs, labels.limit(0))
    assert {r.score for r in toxicity.score_toxicity(docs, none).collect()} == {0.0}
    assert toxicity.score_toxicity(docs.limit(0), model).count() == 0


def test_toxicity_keeps_every_word(spark):
    """Words of few examples are features too: a text that shares any word with an example has neighbours."""
    rows = [(i, f"plain{i // 2} talk{i // 3}" if i >= 12 else f"foul{i // 3} spite{i // 2}") for i in range(90)]
    docs = spark.createDataFrame([*rows, (200, "foul1"), (201, "plain20"), (202, "unheard")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 12)) for i, _ in rows], "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.score_toxicity(docs, toxicity.train(docs, labels)).collect()}
    assert {i % 3 for i in got[200].evidence_ids if i // 3 == 1} and got[200].predicted == 1
    assert any(i // 2 == 20 for i in got[201].evidence_ids) and got[201].predicted == 0
    assert not got[202].evidence_ids
    assert all(got[i].evidence_ids for i, _ in rows)


def article(html):
    import html as h

    m = re.search("<article>(.*?)</article>", html or "", re.S)
    parts = [" ".join(h.unescape(re.sub("<br>", " ", x)).split()) for x in re.split("</?(?:p|h1)>", re.sub("</?b>", "", m[1] if m else ""))]
    return "\n\n".join(p for p in parts if p)


def test_wrapper_induction(spark):
    got = {r.page_id: (r.text, r.n_chars) for r in queries.op4_html_extraction(spark, SF).collect()}
    pages = pq.read_table(f"{SF}/pages.parquet").to_pylist()
    assert got == {p["page_id"]: (article(p["html"]), len(article(p["html"]))) for p in pages}


def test_wrapper_induction_without_marks(spark):
    """Sites that mark nothing: the alignment alone finds the slot; shared parts, link lists and comments go."""
    page = lambda i: f"""<html><body><div id=top>Our site<p>Fixed slogan</div><table><tr><td>{''.join(f'<a href=x>link {i + j}</a> ' for j in range(9))}</td>
        <td id=c><p>Lead {i} of the &eacute;ssay &amp; more<p>Second   part {i * 7}<br>goes on<ul><li>one {i}<li>two</ul><p>Always the same line</td></tr></table>
        <div class="user-comments"><p>First! {i}</div><form>Mail <input></form><script>var x="<p>no</p>";</script><p>All rights reserved"""  # noqa: E731
    rows = [(i, f"http://a.example/{i}", page(i), "c") for i in range(40)] + [(40, None, None, "c"), (41, "nonsense", "", "c"), (42, "http://b.example/", "plain text", "c"), (42, "http://b.example/", "plain text", "c")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string").repartition(4)
    for limit in (W.BROADCAST_BYTES, 0):
        got = {r.page_id: r.text for r in W.extract_main_text(df, broadcast_bytes=limit).collect()}
        assert got[5] == "Lead 5 of the éssay & more\n\nSecond part 35 goes on\n\none 5"  # what is the same on all pages is template
        assert got[40] == got[41] == "" and got[42] == "plain text"
    assert W.extract_main_text(df.limit(0)).count() == 0


def test_wrapper_induction_needs_no_names(spark):
    """Pages whose classes and speaking elements are gone give the same texts; the alignment alone tells the article."""
    pages = pq.read_table(f"{SF}/pages.parquet").to_pylist()
    bare = lambda h: re.sub(r"<(/?)(?:article|nav|footer|aside|header)\b[^>]*>", r"<\1div>", re.sub(r' class="[^"]*"', "", h or ""))
    df = spark.createDataFrame([(r["page_id"], r["url"], bare(r["html"])) for r in pages], "page_id long, url string, html string").repartition(3)
    got = {r.page_id: r.text for r in W.extract_main_text(df).collect()}
    assert got == {r["page_id"]: article(r["html"]) for r in pages}
    page = bare(pages[0]["html"])
    assert W.main_text(page, W.Template(), {}, None) != got[pages[0]["page_id"]]  # without a template the menu and the footer stay


def test_wrapper_induction_of_deep_and_long_pages(spark):
    deep = "<article>" + "<div>x" * 1200 + "<p>end" + "</div>y" * 1200 + "</article>"
    long = "<article>" + "".join(f"<p>line {i}" for i in range(20_000)) + "</article>"
    df = spark.createDataFrame([(1, "http://d.example/", deep), (2, "http://l.example/", long), (3, "http://d.example/", "<article>short</article>")], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in W.extract_main_text(df).collect()}
    assert got[1] == "\n\n".join(["x"] * 1200 + ["end"] + ["y"] * 1200) and got[3] == "short"
    assert got[2] == "\n\n".join(f"line {i}" for i in range(20_000))


def test_templates_do_not_depend_on_the_order_of_rows(spark):
    pages = [(i, "h", f"<body><div><ul><li>a{i % 7}</ul></div><div><h1>t{i}</h1>{'<p>x' * (i % 5)}</div>{'<table><tr><td>z</table>' * (i % 3)}</body>") for i in range(60)]
    made = set()
    for seed in range(3):
        rows = pages[:]
        random.Random(seed).shuffle(rows)
        made.add(bytes(W.induce_templates(spark.createDataFrame(rows, "page_id long, host string, html string")).first().template))
    assert len({W.pickle.dumps((t.root, sorted((p, x[:5], sorted(x[5].items())) for p, x in t.stats.items()))) for t in map(W.Template, made)}) == 1


def test_wrapper_induction_of_copies(spark):
    """Many copies of one page, marked or not, come out whole; so does a heading that all articles of a host share."""
    marked = lambda i: f"<html><body><nav>menu</nav><article><h1>Daily note</h1><p>Story {i}</p></article><footer>end</footer></body></html>"
    rows = [(i, "http://copies.example/x", marked(0)) for i in range(25)] + [(100 + i, "http://shared.example/x", marked(i)) for i in range(25)] + [(200 + i, "http://bare.example/x", "<body><div><p>One text</p></div></body>") for i in range(25)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)
    got = {r.page_id: r.text for r in W.extract_main_text(df).collect()}
    assert got == {i: "One text" if i >= 200 else f"Daily note\n\nStory {i - 100 if i >= 100 else 0}" for i, _, _ in rows}


def test_tree_matching():
    leaf = lambda x: (x, ())
    a, b = ("r", (leaf("a"), leaf("b"), ("c", (leaf("d"),)))), ("r", (leaf("b"), ("c", (leaf("e"), leaf("d")))))
    assert W.match(a, b, {}) == 4 and W.align(a[1], b[1]) == [(1, 0), (2, 1)]
    assert W.merge_shapes(a, b) == ("r", (leaf("a"), leaf("b"), ("c", (leaf("e"), leaf("d")))))


def test_digests_of_many_words():
    """Features of words taken together are those of each word, and texts scored in batches of any size score alike."""
    words = [b"a", b"abcd", b"abcdef", b"abcdefgh", "äöüß".encode(), b"x" * 40]
    flat, sizes = toxicity.digests(words)
    assert [flat[a:b].tolist() for a, b in zip(np.cumsum(sizes) - sizes, np.cumsum(sizes))] == [toxicity.feature_hashes(w) for w in words]
    assert toxicity.digests([])[0].tolist() == []
    rng = random.Random(2)
    texts = [Counter(rng.choice("good bad ugly fine lovely nasty awful plain".split()).encode() for _ in range(8)) for _ in range(300)]
    examples = [(i, i % 2, 1.0, *map(np.array, zip(*Counter({h: n for w, n in t.items() for h in toxicity.feature_hashes(w)}).items()))) for i, t in enumerate(texts)]
    model = toxicity.Model([(i, y, r, np.array(h, dtype=np.uint64), n) for i, y, r, h, n in examples], block=16)
    terms = toxicity.Terms(model.hashes)
    asked = terms.counts([b" ".join(t.elements()) for t in texts])
    assert model.score(asked) == [model.score([a])[0] for a in asked]


def test_features_take_no_call_a_word(monkeypatch):
    """New words cost no Python call each, and parts and pieces of long words add up to what plain dictionaries count."""
    words = [f"word{i}x{i % 7}".encode() for i in range(5000)]
    terms, calls = toxicity.Terms(np.unique(toxicity.digests(words[::3])[0])), Counter()
    sys.setprofile(lambda frame, event, arg: calls.update([event]))
    try:
        terms.counts([b" ".join(words)])
    finally:
        sys.setprofile(None)
    assert calls["call"] + calls["c_call"] < len(words)
    monkeypatch.setattr(toxicity, "PART", 64)
    monkeypatch.setattr(toxicity, "LONG", 16)
    texts = [b"", b"  a abcd  abcde " + b"abcdefgh" * 9, b" ", "äöüß abcd\xff".encode() + b" " + b"y" * 200, b"abcd " * 40, b"abcdefgh" * 9 + b"i"]
    known = np.unique(toxicity.digests([b"abcd", b"abcdefgh" * 9, b"y" * 200, "äöüß".encode()])[0])
    for text, (at, n) in zip(texts, toxicity.Terms(known).counts(texts)):
        want = Counter(h for w in text.split() for h in toxicity.feature_hashes(w) if h in known)
        assert dict(zip(known[at].tolist(), n.tolist())) == want and at.tolist() == sorted(at)
    assert len({h for w in words for h in toxicity.feature_hashes(w)}) == len({w for w in words} | {b"^" + w[:k] for w in words for k in toxicity.STARTS if len(w) >= k})
    assert toxicity.Terms(known[:0]).counts([b"abcd", b""])[0][0].tolist() == []


def test_bpe_pairs_contracted_before_the_recursion():
    """Sure pairs of bytes leave fewer rows to the recursion and change no ids, whatever the order of the ranks."""
    rng = random.Random(7)
    for n in (5, 20, 60, 200):
        pieces = sorted({"".join(rng.choices("abc", k=rng.randint(2, 5))).encode() for _ in range(n)})
        rng.shuffle(pieces)  # a token may rank below its parts
        ranks = {t: i for i, t in enumerate([bytes([i]) for i in range(256)] + pieces)}
        engine, words = byte_bpe.DuckBpe(ranks), sorted({"".join(rng.choices("abc", k=rng.randint(1, 14))) for _ in range(300)})
        engine.learn(words)
        for w in words:
            ids = list(w.encode())
            while found := [(ranks[t], i) for i, (a, b) in enumerate(zip(ids, ids[1:])) if (t := engine.pieces[a] + engine.pieces[b]) in ranks]:
                rank, i = min(found)
                ids[i : i + 2] = [rank]
            assert np.frombuffer(engine.known[w], dtype="<u4").tolist() == ids
    engine = byte_bpe.DuckBpe({t: i for i, t in enumerate(byte_bpe.read_ranks(P.path("byte_bpe_50k.tiktoken")))})
    raw = [w.encode() for w in {w for d in documents()[:100] for w in regex.findall(P.PATTERN, d["text"] or "")}]
    tokens, sizes = engine._begun(raw)
    assert sizes.sum() == len(tokens) < 0.75 * sum(map(len, raw)) and len(sizes) == len(raw)
    edges = np.cumsum(sizes)
    assert [b"".join(map(engine.pieces.__getitem__, tokens[e - n : e].tolist())) for e, n in zip(edges, sizes)] == raw


def test_splitter_equals_the_pattern():
    rng, find, quick = random.Random(8), regex.compile(P.PATTERN).findall, byte_bpe.splitter(P.PATTERN)
    texts = [f" a{chr(c)}{chr(c)}'s {chr(c)} 1{chr(c)}." for c in range(0x300)]
    texts += ["".join(rng.choices([chr(c) for c in range(0x250)] + [" "] * 200 + ["'"] * 20, k=60)) for _ in range(2000)]
    assert [quick(x) for x in texts] == [find(x) for x in texts]
    assert byte_bpe.splitter(r"\w+|\W")("a b") == ["a", " ", "b"]
