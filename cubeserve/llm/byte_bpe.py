"""Byte-level BPE by recursive DuckDB queries inside each task.

A task's distinct pre-tokens become rows (word, position, token). The recursive query joins neighbouring tokens to
the merge table and contracts, in every word, the leftmost pair of least rank, until no word has a mergeable pair.
Pairs of bytes are contracted before if no merge of lower or equal rank could take one of the two: neither with any
token on the left that ends with the byte before, nor with any on the right that begins with the byte behind. Such a
pair meets in every order of merges, and as its token takes part in merges of higher ranks only, no other one changes.
Decoding joins the ids to the vocabulary and concatenates in an ordered aggregation.

Long words are cut into segments, whose ids are found in the same way (there a step contracts every occurrence of the
pair) and then joined two by two: the tokens on both sides of a cut are encoded again together, over a wider and
wider reach, until the outermost ones come out as they were. Each two neighbours in the result then are neighbours in
some encoded piece, and that makes it the encoding of the whole: a merge across a border of two tokens would also
be made if the two stood alone.

Defined cases: null and empty texts have no ids and decode to no bytes; a pre-token of any length is taken
whole, in time about proportional to it (the recursion restarts from its last rows when they would take too much memory); repeated rows are encoded
row by row; an empty table gives an empty result; other columns are ignored.
"""

import base64
import re
import uuid
from pathlib import Path

import numpy as np
from cubeserve import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import pick, slices, text_slices, worker_cache

#: Bytes of text handled at a time, bytes of new words in one recursion, its rows over all steps, words kept by a worker.
TEXT_CHARS, WORD_BYTES, STEP_ROWS, CACHE_WORDS = 1_000_000, 200_000, 3_000_000, 800_000
#: Words of more bytes are cut into segments of so many; tokens on each side of a cut that are first encoded again.
LONG, SEGMENT, REACH = 256, 64, 4
#: Above all ranks.
NEVER = 2**31 - 1

# A row knows the token and the place that follow it, so that a step needs equi-joins and one aggregation, no sort.
CONTRACT = """
WITH RECURSIVE state(step, word, pos, tok, npos, ntok) AS (
    SELECT 0, word, pos, tok, lead(pos) OVER w, lead(tok) OVER w FROM start WINDOW w AS (PARTITION BY word ORDER BY pos)
    UNION ALL
    (
        WITH best AS (
            SELECT word, min((m.rank::BIGINT << 32) | pos) AS best
            FROM state JOIN merges m ON m.pair = (tok::BIGINT << 32) | ntok WHERE step < $1 GROUP BY word
        ), pair AS (
            SELECT b.word, best & 4294967295 AS spot, (best >> 32)::INT AS merged, l.npos AS gone
            FROM best b JOIN state l ON l.word = b.word AND l.pos = best & 4294967295
        ), cut AS (
            SELECT p.*, r.npos AS far, r.ntok AS fartok FROM pair p JOIN state r ON r.word = p.word AND r.pos = p.gone
        )
        SELECT step + 1, s.word, pos,
            CASE WHEN pos = spot THEN merged ELSE tok END,
            CASE WHEN pos = spot THEN far ELSE npos END,
            CASE WHEN pos = spot THEN fartok WHEN npos = spot THEN merged ELSE ntok END
        FROM state s JOIN cut c ON s.word = c.word WHERE pos <> gone
    )
)
SELECT word, max(step) AS step, list(tok ORDER BY pos) AS ids
FROM state JOIN (SELECT word, max(step) AS last FROM state GROUP BY word) USING (word) WHERE step = last GROUP BY word
"""
# Every occurrence of the word's least pair at once; of overlapping ones each second, from the left. A rank whose token
# can be merged further at a lower rank (`alone`) is contracted once a step, as the order then matters.
CONTRACT_RUNS = """
WITH RECURSIVE state(step, word, pos, tok) AS (
    SELECT 0, word, pos, tok FROM start
    UNION ALL
    (
        WITH pairs AS (
            SELECT step, word, pos, tok, lead(pos) OVER w AS npos, lead(tok) OVER w AS ntok FROM state WINDOW w AS (PARTITION BY word ORDER BY pos)
        ), hit AS (
            SELECT word, pos, npos, rank, alone FROM pairs JOIN merges ON pair = (tok::BIGINT << 32) | ntok WHERE step < $1
        ), best AS (
            SELECT word, min(rank) AS rank FROM hit GROUP BY word
        ), same AS (
            SELECT h.*, lag(npos) OVER v AS before, row_number() OVER v AS nth FROM hit h JOIN best USING (word, rank) WINDOW v AS (PARTITION BY word ORDER BY pos)
        ), runs AS (
            SELECT *, max(CASE WHEN before IS DISTINCT FROM pos THEN nth END) OVER (PARTITION BY word ORDER BY pos) AS begins FROM same
        ), chosen AS (
            SELECT word, pos, npos, rank FROM runs WHERE CASE WHEN alone THEN nth = 1 ELSE (nth - begins) % 2 = 0 END
        )
        SELECT s.step + 1, s.word, s.pos, coalesce(c.rank, s.tok)
        FROM state s JOIN best b ON b.word = s.word LEFT JOIN chosen c ON c.word = s.word AND c.pos = s.pos
        LEFT JOIN chosen g ON g.word = s.word AND g.npos = s.pos WHERE g.word IS NULL
    )
)
SELECT word, max(step) AS step, list(tok ORDER BY pos) AS ids
FROM state JOIN (SELECT word, max(step) AS last FROM state GROUP BY word) USING (word) WHERE step = last GROUP BY word
"""
DECODE = "SELECT doc, string_agg(piece, '' ORDER BY pos) AS body FROM ids JOIN vocabulary USING (id) GROUP BY doc"


def splitter(split: str):
    """Finds the pre-tokens of a text. For texts without characters from U+0250 on, the pattern of the tokenizers is
    spelled out for Python's own engine, which is faster: a class then holds those of its characters that are below."""
    find = regex.compile(split).findall
    if split != _tokenizer_assets.PATTERN:
        return find
    letters, numbers, spaces = ("".join(rf"\u{c:04x}" for c in range(0x250) if regex.fullmatch(kind, chr(c))) for kind in (r"\p{L}", r"\p{N}", r"\s"))
    near = re.sub(r"\[\^\\s\\p\{L\}\\p\{N\}\]", lambda _: f"[^{spaces}{letters}{numbers}]", split)
    for kind, chars in ((r"\p{L}", f"[{letters}]"), (r"\p{N}", f"[{numbers}]"), (r"\s", f"[{spaces}]"), (r"\S", f"[^{spaces}]")):
        near = near.replace(kind, chars)
    quick, far = re.compile(near).findall, re.compile("[^\\x00-\\u024f]").search
    return lambda x: quick(x) if x.isascii() or not far(x) else find(x)


class DuckBpe:
    """Merge table and vocabulary in one in-memory DuckDB; encodes words and decodes id sequences."""

    def __init__(self, ranks: dict, memory: str = "200MB", cache_words: int | None = None):
        import duckdb

        self.cache_words = CACHE_WORDS if cache_words is None else cache_words

        pairs = [(a << 32 | b, r) for t, r in ranks.items() for i in range(1, len(t)) if (a := ranks.get(t[:i])) is not None and (b := ranks.get(t[i:])) is not None]
        self.pieces = {r: t for t, r in ranks.items()}
        early = {x for pair, r in pairs for x in (pair >> 32, pair & 0xFFFFFFFF) if r < x}
        self.bytewise = self._bytewise(pairs, early)
        self.single = np.array([ranks[bytes([i])] for i in range(256)], dtype=np.int32)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": memory, "temp_directory": ""})
        for name, table in (("merges", {"pair": pa.array([p for p, _ in pairs], pa.int64()), "rank": pa.array([r for _, r in pairs], pa.int32()), "alone": pa.array([r in early for _, r in pairs])}), ("vocabulary", {"id": pa.array(list(ranks.values()), pa.int32()), "piece": [t.decode("latin-1") for t in ranks]})):
            self.db.register("given", pa.table(table))
            self.db.execute(f"CREATE TABLE {name} AS SELECT * FROM given")
            self.db.unregister("given")
        self.known: dict[str, bytes] = {}

    def _bytewise(self, pairs: list, early: set) -> np.ndarray:
        """Of two bytes x, y: the rank of their merge (if its token is in none of a lower rank), the least rank of a merge
        of any token that ends with x and the byte y, and the least of one of the byte x and any token that begins with y."""
        out = [[NEVER] * 65536 for _ in range(3)]
        for pair, rank in pairs:
            a, b = self.pieces[pair >> 32], self.pieces[pair & 0xFFFFFFFF]
            at = a[-1] << 8 | b[0]
            if len(b) == 1:
                out[1][at] = min(out[1][at], rank)
            if len(a) == 1:
                out[2][at] = min(out[2][at], rank)
            if len(a) == len(b) == 1 and rank not in early:
                out[0][at] = rank
        return np.array(out, dtype=np.int32).reshape(3, 256, 256)

    def _begun(self, raw: list):
        """(starting ids of all words, how many each has): their bytes, and the pairs of bytes that surely are contracted."""
        body, sizes = np.frombuffer(b"".join(raw), dtype=np.uint8), np.fromiter(map(len, raw), dtype=np.int64, count=len(raw))
        first = np.cumsum(sizes) - sizes
        begins = np.zeros(len(body) + 1, dtype=bool)
        begins[first] = True
        x, y, inner = body[:-1], body[1:], ~begins[1:-1]
        rank, left, right = self.bytewise[0][x, y], np.full(len(x), NEVER, dtype=np.int32), np.full(len(x), NEVER, dtype=np.int32)
        left[1:] = np.where(inner[:-1], self.bytewise[1][x[:-1], x[1:]], NEVER)
        right[:-1] = np.where(inner[1:], self.bytewise[2][y[:-1], y[1:]], NEVER)
        sure = np.flatnonzero(inner & (rank < left) & (rank < right))
        tokens, kept = self.single[body], np.ones(len(body), dtype=bool)
        tokens[sure], kept[sure + 1] = rank[sure], False
        return tokens[kept], np.add.reduceat(kept, first, dtype=np.int64) if len(raw) else sizes

    def _contract(self, flat: np.ndarray, sizes: np.ndarray, query: str = CONTRACT) -> list:
        """Final ids of each word, as little-endian unsigned 32-bit integers; flat: the starting ids of one word after the other."""
        out = [b""] * len(sizes)
        todo = np.arange(len(sizes), dtype=np.int32)
        while len(todo):
            at = np.arange(len(flat), dtype=np.int64) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            self.db.register("start", pa.table({"word": np.repeat(todo, sizes), "pos": at, "tok": flat}))
            most = max(1, STEP_ROWS // max(1, len(flat)))
            found = self.db.sql(query, params=[most]).to_arrow_table()
            self.db.unregister("start")
            ids = found.column("ids").combine_chunks()
            edges, values = ids.offsets.to_numpy().astype(np.int64), ids.values.to_numpy().astype(np.int32)
            words, body, places = found.column("word").to_numpy(), values.astype("<u4").tobytes(), (4 * edges).tolist()
            for k, word in enumerate(words.tolist()):
                out[word] = body[places[k] : places[k + 1]]
            left = np.flatnonzero(found.column("step").to_numpy() >= most)  # these go on from here
            todo, sizes = words[left].astype(np.int32), edges[left + 1] - edges[left]
            flat = np.concatenate([values[:0], *(values[edges[k] : edges[k + 1]] for k in left)])
        return out

    def _encoded(self, raw: list) -> list:
        """Ids of each byte string, many in one recursion, every occurrence of a pair at once."""
        out: list = []
        for lo, hi in slices([len(b) for b in raw], WORD_BYTES):
            out += self._contract(self.single[np.frombuffer(b"".join(raw[lo:hi]), dtype=np.uint8)], np.array([len(b) for b in raw[lo:hi]], dtype=np.int64), CONTRACT_RUNS)
        return [np.frombuffer(ids, dtype="<u4").tolist() for ids in out]

    def _long(self, raw: bytes) -> np.ndarray:
        """Ids of a long word, out of those of its segments."""
        parts = self._encoded([raw[i : i + SEGMENT] for i in range(0, len(raw), SEGMENT)])
        while len(parts) > 1:
            made = {i: None for i in range(0, len(parts) - 1, 2)}
            reach = REACH
            while todo := [i for i, x in made.items() if x is None]:
                windows = [b"".join(map(self.pieces.__getitem__, parts[i][-reach:] + parts[i + 1][:reach])) for i in todo]
                for i, ids in zip(todo, self._encoded(windows)):
                    left, right = parts[i], parts[i + 1]
                    if (reach >= len(left) or ids[0] == left[-reach]) and (reach >= len(right) or ids[-1] == right[reach - 1]):
                        made[i] = left[:-reach] + ids + right[reach:]
                reach *= 4
            parts = [*made.values(), *parts[2 * len(made) :]]
        return np.array(parts[0], dtype=np.int32)

    def learn(self, words) -> None:
        """Puts the ids of new words (as little-endian unsigned 32-bit integers) into `known`."""
        pairs = [(w, w.encode()) for w in sorted(words, key=len)]
        for w, b in pairs:
            if len(b) > LONG:
                self.known[w] = self._long(b).astype("<u4").tobytes()
        words, raw = [w for w, b in pairs if len(b) <= LONG], [b for _, b in pairs if len(b) <= LONG]
        for lo, hi in slices([len(b) for b in raw], WORD_BYTES):
            self.known.update(zip(words[lo:hi], self._contract(*self._begun(raw[lo:hi]))))

    def encode(self, texts: list, find) -> list:
        """Ids of each text as bytes."""
        pieces = [find(t) for t in texts]
        if len(self.known) > self.cache_words:
            self.known.clear()
        if new := set().union(*pieces).difference(self.known):  # looks up the few, does not walk the many
            self.learn(new)
        return [b"".join(map(self.known.__getitem__, p)) for p in pieces]

    def decode(self, ids: list) -> list:
        """Bytes of each sequence of ids (given as bytes)."""
        sizes = np.array([len(x) // 4 for x in ids])
        if not sizes.sum():
            return [b""] * len(ids)
        self.db.register("ids", pa.table({"doc": np.repeat(np.arange(len(ids), dtype=np.int32), sizes), "pos": np.arange(sizes.sum(), dtype=np.int32), "id": np.frombuffer(b"".join(ids), dtype="<u4").astype(np.int32)}))
        found = self.db.sql(DECODE).to_arrow_table()
        self.db.unregister("ids")
        out = [b""] * len(ids)
        for doc, body in zip(found.column("doc").to_pylist(), found.column("body").to_pylist()):
            out[doc] = body.encode("latin-1")
        return out


def read_ranks(path: str) -> list[bytes]:
    """Token bytes in the order of their ranks, from a rank file (base64 token, rank)."""
    rows = sorted((int(n), base64.b64decode(t)) for t, n in map(bytes.split, Path(path).read_bytes().splitlines()) )
    if [n for n, _ in rows] != list(range(len(rows))):
        raise ValueError("ranks must be 0..n-1")
    return [t for _, t in rows]


def _engine(docs: DataFrame, ranks_file: str, cache_words: int | None = None):
    shared, token = docs.sparkSession.sparkContext.broadcast(read_ranks(ranks_file)), uuid.uuid4().hex
    return lambda: worker_cache("byte bpe", token, lambda: DuckBpe({t: i for i, t in enumerate(shared.value)}, cache_words=cache_words))


def encode_texts(docs: DataFrame, ranks_file: str, split: str, round_trip: bool = False, cache_words: int | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_tokens, ids (binary: little-endian unsigned 32-bit integers); with round_trip also decoded (binary).

    cache_words bounds what a worker remembers (about 300 bytes a word); it changes time and memory, not results.
    """
    docs = pick(docs, doc_id=doc_id, text=text)
    engine = _engine(docs, ranks_file, cache_words)

    def run(batches):
        find, bpe = splitter(split), engine()
        for batch in batches:
            for lo, hi, texts in text_slices(batch.column(1), TEXT_CHARS):
                ids = bpe.encode([x.decode() for x in texts], find)
                columns = [batch.column(0).slice(lo, hi - lo), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(ids, pa.binary())]
                if round_trip:
                    columns.append(pa.array(bpe.decode(ids), pa.binary()))
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_tokens", "ids", "decoded"][: len(columns)])

    return docs.mapInArrow(run, "doc_id long, n_tokens long, ids binary" + ", decoded binary" * round_trip)


def decode_ids(encoded: DataFrame, ranks_file: str, doc_id: str = "doc_id", ids: str = "ids") -> DataFrame:
    """doc_id, decoded (binary) of id sequences as encode_texts gives them; null ids decode to no bytes."""
    engine = _engine(encoded, ranks_file)

    def run(batches):
        bpe = engine()
        for batch in batches:
            rows = [x or b"" for x in batch.column(1).to_pylist()]
            for lo, hi in slices([len(x) for x in rows], 4 * TEXT_CHARS):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(bpe.decode(rows[lo:hi]), pa.binary())], names=["doc_id", "decoded"])

    return encoded.select(encoded[doc_id].cast("long").alias("doc_id"), encoded[ids].cast("binary").alias("ids")).mapInArrow(run, "doc_id long, decoded binary")
