"""Exact Jaccard self-join of documents' word n-gram sets by size-banded tiles and hashed bitmap signatures.

Sets of sizes a and b reach similarity num/den only if they differ in at most h = (a+b)(den-num)/(den+num)
elements. Sizes are cut into bands; in the band of the larger set, the hash range is cut into more than h segments, so
two similar sets agree in all elements of at least one segment. A tile is (band, segment, contents of the segment):
only sets that share a tile are compared. A set joins the tiles of its own band and of those bands into which a
similar larger set can fall. Tiles travel packed in arrays, and only tiles with two different sets yield rows.

A passage that many documents share fills some of their segments alone and so makes large tiles. Bands have more
segments than h demands: a set with more filled segments outside large tiles than it may differ in meets each similar
set in a small tile, and leaves its large tiles. In these only the others remain, mostly members of large groups of
similar sets.

Compared sets first show bitmaps: every element sets one bit by its hash, so the number of differing bits bounds the
difference from below and the overlap from above. Only for what passes are the sorted arrays sent and intersected.

For components, each tile first compares its members with one pivot, then with the member that has gained most links
(the text that the others were made from, as a rule); pairs that are then still in different components are compared
in full, block by block of a tile's members, never the whole tile in one task, and only pairs that pass the bitmaps
become rows. With every_link=True all pairs of a tile are compared and all links are returned. Equal sets are one
node all along.

Elements and sets are 64-bit hashes (two different words, shingles or sets of one hash would count as equal).

Defined cases: a text without words (null, empty, white space) has the empty set, links with nothing and is its own
component; texts with fewer than n words have one element, their whole sequence; repeated rows and equal sets share a
component; rows with a null id take no part in links and have a null component; an empty table gives an empty result;
other columns are ignored.
"""

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from .common import byte_texts, pick, release_caches, slices, text_slices, written

#: Bytes of text shingled at a time, signatures packed before they are sent, bits of a bitmap for each element.
TEXT_BYTES, PACK, BITS = 2 << 20, 1_000_000, 4
#: Tiles up to so many sets give all their pairs at once; larger ones go through pivots. Members compared in one block, requests that are broadcast, links that the driver follows (16 bytes each).
SMALL, MEMBERS, BROADCAST_ROWS, DRIVER_LINKS = 6, 512, 200_000, 500_000
BAND_GROWTH = 1.5


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> np.uint64(shift)
        x *= np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def shingle_sets(texts: list, n: int):
    """(elements, edges): the sorted distinct shingle hashes of all texts, one after the other, and where each begins."""
    words = [t.lower().split() for t in texts]  # bytes: A-Z only, and only ASCII white space parts words
    counts = np.array([len(w) for w in words], dtype=np.int64)
    flat = np.empty(counts.sum(), dtype=object)
    at = 0
    for w in words:
        flat[at : at + len(w)] = w
        at += len(w)
    hashed = pd.util.hash_array(flat, categorize=False) if len(flat) else np.zeros(0, dtype=np.uint64)
    sums = np.zeros(len(hashed), dtype=np.uint64)
    factors = mix(np.arange(1, n + 1, dtype=np.uint64)) | np.uint64(1)  # without linear relations, so that permuted words differ
    rolled = [hashed * f for f in factors]
    starts = np.concatenate(([0], np.cumsum(counts)))
    for i in range(n):
        full = max(0, len(hashed) - i)
        sums[:full] += rolled[i][i : i + full]
    elements, edges = [], [0]
    for lo, hi in zip(starts[:-1], starts[1:]):
        m = hi - lo
        if m >= n:
            own = np.unique(mix(sums[lo : hi - n + 1]))
        elif m:
            own = mix(np.array([sum((int(rolled[i][lo + i]) for i in range(m)), start=int(m) * 0x632BE59BD9B4E019) & (2**64 - 1)], dtype=np.uint64))
        else:
            own = np.zeros(0, dtype=np.uint64)
        elements.append(own)
        edges.append(edges[-1] + len(own))
    return (np.concatenate(elements) if elements else np.zeros(0, dtype=np.uint64)), np.array(edges)


def set_ids(elements: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """One number for each set, the same for equal sets."""
    total = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(mix(elements ^ np.uint64(0xD1B54A32D192ED03)))))
    return mix(total[edges[1:]] - total[edges[:-1]] + np.diff(edges).astype(np.uint64))


class Bands:
    """Size bands and their numbers of segments for one threshold."""

    def __init__(self, num: int, den: int):
        self.num, self.den = num, den
        self.upper = [0]
        while self.upper[-1] < 2**40:
            self.upper.append(max(self.upper[-1] + 1, int(self.upper[-1] * BAND_GROWTH)))
        self.upper = np.array(self.upper, dtype=np.int64)
        most = self.differ(self.upper, self.upper) + 1
        self.segments = most + np.where(most > 1, most // 4 + 2, 0)

    def differ(self, a, b):
        """How many elements sets of these sizes may differ in."""
        return (a + b) * (self.den - self.num) // (self.den + self.num)

    def largest(self, n):
        """Size of the largest similar set."""
        return n * self.den // self.num

    def of(self, n):
        return np.searchsorted(self.upper, n)


def signatures(elements: np.ndarray, edges: np.ndarray, bands: Bands):
    """(tile, entry) of all sets, and the entries' (set number, band, margin).

    An entry is a set in one band. It has a tile for each filled segment, and for empty ones too where the filled are no
    more than the set may differ in. margin: how many filled segments any similar set of the band shares at least.
    """
    sizes = np.diff(edges)
    tiles, owners, entries, at = [], [], [], 0
    low, high = bands.of(sizes), bands.of(bands.largest(sizes))
    mixed = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(mix(elements))))
    owner = np.repeat(np.arange(len(sizes)), sizes)
    for step in range(int((high - low).max(initial=0)) + 1):
        band = np.minimum(low + step, high)
        # a pair of this band has its larger set in it; where no difference is allowed, only equal sets could meet
        upper = bands.upper[band]
        on = (low + step <= high) & (sizes > 0) & (bands.differ(upper, upper) > 0)
        if not on.any():
            continue
        chosen = np.flatnonzero(on[owner])
        who = owner[chosen]
        segments = bands.segments[band]
        cell = ((elements[chosen] >> np.uint64(32)) * segments[who].astype(np.uint64)) >> np.uint64(32)
        first = np.flatnonzero(np.concatenate(([True], (who[1:] != who[:-1]) | (cell[1:] != cell[:-1]))))
        last = np.concatenate((first[1:], [len(chosen)])) - 1
        content = mixed[chosen[last] + 1] - mixed[chosen[first]]
        label = mix(band.astype(np.uint64)[who[first]] * np.uint64(1_000_003) + cell[first])
        number = np.cumsum(on) - 1 + at
        tiles.append(mix(content ^ label))
        owners.append(number[who[first]])
        filled = np.bincount(who[first], minlength=len(sizes))
        margin = filled - bands.differ(sizes, np.maximum(sizes, np.minimum(bands.largest(sizes), upper)))
        for i in np.flatnonzero(on & (margin <= 0)):
            empty = np.setdiff1d(np.arange(segments[i], dtype=np.uint64), cell[first][who[first] == i])
            tiles.append(mix(mix(np.uint64(band[i]) * np.uint64(1_000_003) + empty)))
            owners.append(np.full(len(empty), number[i]))
        entries.append((np.flatnonzero(on), band[on], margin[on]))
        at += int(on.sum())
    if not tiles:
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64), (np.zeros(0, dtype=np.int64),) * 3
    return np.concatenate(tiles), np.concatenate(owners), tuple(np.concatenate(x) for x in zip(*entries))


def _signed(x: np.ndarray):
    return pa.array(x.view(np.int64), pa.int64())


def bitmap(elements: np.ndarray, bits: int) -> np.ndarray:
    """Packed bits set by the elements' hashes; `bits` is a power of two."""
    out = np.zeros(bits, dtype=np.uint8)
    out[(elements & np.uint64(bits - 1)).astype(np.int64)] = 1
    return np.packbits(out)


def signature_map(elements: np.ndarray) -> np.ndarray:
    return bitmap(elements, 1 << max(6, int(BITS * len(elements)).bit_length()))


def possible(m: int, k: int, a: np.ndarray, b: np.ndarray, num: int, den: int) -> bool:
    """Whether sizes and bitmaps leave it open that two sets reach the threshold."""
    most = (m + k) * (den - num) // (den + num)
    if abs(m - k) > most:
        return False
    a, b = folded(a, b)
    return int(np.bitwise_count(a ^ b).sum()) <= most


def linked(a: np.ndarray, b: np.ndarray, num: int, den: int) -> bool:
    """Whether two sorted sets reach the threshold, by their exact intersection."""
    at = np.searchsorted(a, b)
    at[at == len(a)] = 0
    both = int((a[at] == b).sum())
    return both > 0 and den * both >= num * (len(a) + len(b) - both)


def _summarise(rows: DataFrame, n: int) -> DataFrame:
    def run(batches):
        release_caches()
        for batch in batches:
            for lo, hi, texts in text_slices(batch.column(1), TEXT_BYTES):
                elements, edges = shingle_sets(texts, n)
                bits = [signature_map(elements[a:b]).tobytes() for a, b in zip(edges[:-1], edges[1:])]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(np.diff(edges), pa.int64()), _signed(set_ids(elements, edges)), pa.array(bits, pa.binary())], names=["doc_id", "n_shingles", "set_id", "bits"])

    return rows.mapInArrow(run, "doc_id long, n_shingles long, set_id long, bits binary")


def packed(key: np.ndarray, owners: np.ndarray, ids: np.ndarray, margin: np.ndarray, band: np.ndarray) -> bytes:
    """The tiles (48 bits of key) of one bucket, sorted by owner, with ids, margins and bands of the entries they belong to.

    Entries of one set stand together in ids, and its id is sent once.
    """
    first = np.flatnonzero(np.diff(owners, prepend=-1))  # of entries
    used, often = owners[first], np.diff(np.append(first, len(owners)))
    new = np.append(True, ids[used[1:]] != ids[used[:-1]])
    short = lambda x: x.astype("<i4" if x.max() > 32767 or x.min() < -32768 else "<i2")
    columns = short(margin[used]), short(often), band[used].astype("u1"), new, ids[used[new]], (key & np.uint64(0xFFFFFFFF)).astype("<u4"), ((key >> np.uint64(32)) & np.uint64(0xFFFF)).astype("<u2")
    head = np.array([len(used), int(new.sum()), len(key), columns[0].itemsize, columns[1].itemsize], dtype="<i4")
    return b"".join(c.tobytes() for c in (head, *columns))


def unpacked(blob: bytes):
    """((ids, margins, bands) of the entries, keys, owners) of what `packed` made."""
    o = 0

    def column(kind, count):
        nonlocal o
        x = np.frombuffer(blob, dtype=kind, count=count, offset=o)
        o += x.nbytes
        return x

    k, distinct, m, wide, long = column("<i4", 5).tolist()
    margin, often, band, new = column(f"<i{wide}", k), column(f"<i{long}", k), column("u1", k), column(bool, k)
    ids = column(np.uint64, distinct)[np.cumsum(new) - 1]
    low, high = column("<u4", m), column("<u2", m)
    return (ids, margin.astype(np.int32), band), high.astype(np.uint64) << np.uint64(32) | low, np.repeat(np.arange(k), often)


def _tiles(rows: DataFrame, n: int, bands: Bands, parts: int) -> DataFrame:
    """Rows (kind, tile, a, b, band, margin): 0: compare set b with the pivot a; 1: another pair of a small tile; 2: entry (a, band) lies in a large tile."""

    def pack(batches):
        def sent():
            if held:
                tiles, owners = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
                ids, band, margin = (np.concatenate([h[i] for h in held]) for i in (2, 3, 4))
                place = np.argsort(ids, kind="stable")  # entries of one set stand together
                ids, band, margin, rank = ids[place], band[place], margin[place], np.empty(len(place), dtype=np.int64)
                rank[place] = np.arange(len(place))
                bucket, owners = (tiles % np.uint64(parts)).astype(np.int64), rank[owners]
                order = np.argsort(bucket * len(ids) + owners)
                cuts = np.searchsorted(bucket[order], np.arange(parts + 1))
                got = [i for i in range(parts) if cuts[i] < cuts[i + 1]]
                for lo in range(0, len(got), 64):
                    blobs = []
                    for i in got[lo : lo + 64]:
                        at = order[cuts[i] : cuts[i + 1]]
                        blobs.append(packed(tiles[at] // np.uint64(parts), owners[at], ids, margin, band))
                    yield pa.RecordBatch.from_arrays([pa.array(got[lo : lo + 64], pa.int32()), pa.array(blobs, pa.binary())], names=["bucket", "tiles"])

        release_caches()
        seen, held, count, entries = set(), [], 0, 0
        for batch in batches:
            for _, _, texts in text_slices(batch.column(0), TEXT_BYTES):
                for lo in range(0, len(texts), 5000):  # bounds the entries of a pack
                    elements, edges = shingle_sets(texts[lo : lo + 5000], n)
                    ids = set_ids(elements, edges)
                    if entries > 40_000 or count > PACK:
                        yield from sent()
                        seen, held, count, entries = set(), [], 0, 0
                    fresh = np.zeros(len(ids), dtype=bool)  # a set that this task has packed already adds nothing
                    for i, x in enumerate(ids.tolist()):
                        if x not in seen:
                            seen.add(x)
                            fresh[i] = True
                    sizes = np.diff(edges)
                    own = elements[np.repeat(fresh, sizes)]
                    tiles, owners, (number, band, margin) = signatures(own, np.concatenate(([0], np.cumsum(sizes[fresh]))), bands)
                    if len(tiles):
                        held.append((tiles, owners + entries, ids[fresh][number], band, margin))
                        count += len(tiles)
                        entries += len(number)
        yield from sent()

    def meet(batches):
        entries, keys, owners, at = [], [], [], 0
        for batch in batches:
            for bucket, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                entry, key, owner = unpacked(blob)
                entries.append(entry)
                keys.append(key * np.uint64(parts) + np.uint64(bucket))
                owners.append(owner + at)
                at += len(entry[0])
        if not keys:
            return
        ids, margin, band = (np.concatenate(x) for x in zip(*entries))
        key, owner = np.concatenate(keys), np.concatenate(owners)
        del keys, owners, entries
        order = np.argsort(key, kind="stable")
        key = key[order]
        same = key[1:] == key[:-1]
        shared = np.concatenate(([False], same)) | np.concatenate((same, [False]))
        key, entry = key[shared], owner[order[shared]]
        order = np.lexsort((ids[entry], key))
        key, entry = key[order], entry[order]
        own = ids[entry]
        new = np.concatenate(([True], (key[1:] != key[:-1]) | (own[1:] != own[:-1])))[: len(key)]
        key, own, entry = key[new], own[new], entry[new]
        first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))[: len(key)])
        size = np.diff(np.concatenate((first, [len(key)])))
        pairs = []
        for k in range(2, SMALL + 1):
            f = first[size == k]
            for i in range(k):
                for j in range(i + 1, k):
                    pairs.append((own[f + i], own[f + j], np.full(len(f), i > 0)))
        names = ["kind", "tile", "a", "b", "band", "margin"]
        if pairs:
            a, b, rest = (np.concatenate(x) for x in zip(*pairs))
            order = np.lexsort((rest, b, a))
            a, b, rest = a[order], b[order], rest[order]
            new = np.concatenate(([True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])))[: len(a)]
            a, b, rest = a[new], b[new], rest[new]
            yield pa.RecordBatch.from_arrays([pa.array(rest.astype(np.int32)), pa.nulls(len(a), pa.int64()), _signed(a), _signed(b), pa.nulls(len(a), pa.int32()), pa.nulls(len(a), pa.int32())], names=names)
        large = np.flatnonzero(np.repeat(size > SMALL, size))
        for lo in range(0, len(large), 100_000):
            at = large[lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), 2, dtype=np.int32)), _signed(key[at]), _signed(own[at]), pa.nulls(len(at), pa.int64()), pa.array(band[entry[at]], pa.int32()), pa.array(margin[entry[at]], pa.int32())], names=names)

    blobs = rows.select("text").mapInArrow(pack, "bucket int, tiles binary")
    return blobs.repartition(parts, "bucket").mapInArrow(meet, "kind int, tile long, a long, b long, band int, margin int")


def _texts_of(asked: DataFrame, rows: DataFrame, reps: DataFrame) -> DataFrame:
    """set_id, to, text: one text for each asked set, by a broadcast of the asked ids while they are few."""
    asked = written(asked.join(reps, "set_id").select("doc_id", "set_id", "to"), rows.sparkSession, "asked")
    few = asked.agg(F.coalesce(F.sum(F.size("to") + 1), F.lit(0))).first()[0] <= BROADCAST_ROWS
    return rows.join(F.broadcast(asked) if few else asked.hint("merge"), "doc_id").select("set_id", "to", "text")


def _requests(pairs: DataFrame) -> DataFrame:
    """set_id, to (pivot, place, lead): where the sets of pairs are needed. A pivot with many members has several
    places, each with the pivot's set."""
    busy = pairs.groupBy("a").agg(F.least(F.ceil(F.count("*") / MEMBERS), F.lit(4096)).cast("int").alias("places"))
    leads = busy.select(F.col("a").alias("set_id"), F.explode(F.transform(F.sequence(F.lit(0), F.col("places") - 1), lambda i: F.struct(F.col("a").alias("pivot"), i.alias("place"), F.lit(True).alias("lead")))).alias("to"))
    members = pairs.join(busy, "a").select(F.col("b").alias("set_id"), F.struct(F.col("a").alias("pivot"), F.pmod(F.xxhash64("b"), F.col("places")).cast("int").alias("place"), F.lit(False).alias("lead")).alias("to"))
    return leads.union(members)


def _met(sent: DataFrame, parts: int) -> DataFrame:
    """Each pivot's set first, then its members, which stream past it."""
    return sent.repartition(parts, "pivot", "place").sortWithinPartitions("pivot", "place", F.desc("lead"))


def _arrays(pairs: DataFrame, rows: DataFrame, reps: DataFrame, n: int) -> DataFrame:
    """(pivot, place, lead, set_id, n, body) with the sorted arrays of the sets of pairs, each made anew from one text that has it."""
    wanted = _texts_of(_requests(pairs).groupBy("set_id").agg(F.collect_list("to").alias("to")), rows, reps)

    def send(batches):
        kinds = [pa.int64(), pa.int32(), pa.bool_(), pa.int64(), pa.int64(), pa.binary()]
        for batch in batches:
            texts, asked_ids, places = byte_texts(batch.column(2)), batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lo, hi in slices([len(x) * (1 + len(p)) for x, p in zip(texts, places)], 4 * TEXT_BYTES):
                elements, edges = shingle_sets(texts[lo:hi], n)
                got = set_ids(elements, edges).view(np.int64).tolist()
                out = []
                for i in range(lo, hi):
                    own = elements[edges[i - lo] : edges[i - lo + 1]]
                    if got[i - lo] == asked_ids[i]:
                        body = own.tobytes()
                        out += [(t["pivot"], t["place"], t["lead"], asked_ids[i], len(own), body) for t in places[i]]
                for k in range(0, len(out), 1000):
                    yield pa.RecordBatch.from_arrays([pa.array([o[c] for o in out[k : k + 1000]], kind) for c, kind in enumerate(kinds)], names=["pivot", "place", "lead", "set_id", "n", "body"])

    return wanted.mapInArrow(send, "pivot long, place int, lead boolean, set_id long, n long, body binary")


def _compare(pairs: DataFrame, rows: DataFrame, reps: DataFrame, maps: DataFrame, n: int, num: int, den: int, parts: int, seen: bool = False) -> DataFrame:
    """The pairs (a, b) that reach the threshold: first by sizes and bitmaps (unless those were seen), then by exact intersection."""

    def check(batches, test, kind):
        lead = None
        for batch in batches:
            a, b = [], []
            for pivot, is_lead, own, size, body in zip(*(batch.column(c).to_pylist() for c in (0, 2, 3, 4, 5))):
                x = np.frombuffer(body, dtype=kind)
                if is_lead:
                    lead = pivot, size, x
                elif lead and lead[0] == pivot and test(lead[1], size, lead[2], x):
                    a.append(pivot)
                    b.append(own)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    if not seen:
        sent = _requests(pairs).join(maps, "set_id").select("to.*", "set_id", "n", F.col("bits").alias("body"))
        open_ = _met(sent, parts).mapInArrow(lambda x: check(x, lambda m, k, a, b: possible(m, k, a, b, num, den), np.uint8), "a long, b long")
        pairs = written(open_, rows.sparkSession, "possible")
    return _met(_arrays(pairs, rows, reps, n), parts).mapInArrow(lambda x: check(x, lambda m, k, a, b: linked(a, b, num, den), np.uint64), "a long, b long")


def folded(x: np.ndarray, y: np.ndarray):
    """Two packed bitmaps at the length of the shorter (a bit's place is the low bits of a hash)."""
    while len(x) > len(y):
        x = x[: len(x) // 2] | x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] | y[len(y) // 2 :]
    return x, y


def least_reachable(a: np.ndarray, b: np.ndarray):
    """(nodes, labels): the least node reachable over undirected links."""
    nodes, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    u, v, label = at[: len(a)], at[len(a) :], np.arange(len(nodes))
    while True:
        low, new = np.minimum(label[u], label[v]), label.copy()
        for side in (u, v, label[u], label[v]):
            np.minimum.at(new, side, low)
        new = new[new]
        if np.array_equal(new, label):
            return nodes, nodes[label]
        label = new


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, label): the least node reachable over undirected links (a, b). Labels spread to neighbours, then jump to their own label's label.

    Up to DRIVER_LINKS links are followed by the driver: that takes a few stages, not a few for each round.
    """
    spark = links.sparkSession
    if links.count() <= DRIVER_LINKS:
        got = links.select("a", "b").toArrow()
        nodes, labels = least_reachable(*(got.column(i).to_numpy() for i in (0, 1)))
        made = pa.table({"node": pa.array(nodes, pa.int64()), "label": pa.array(labels, pa.int64())})
        return written(spark.createDataFrame(made), spark, "labels")
    edges = written(links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select("b", "a")).distinct(), spark, "edges")
    labels = written(edges.groupBy(F.col("u").alias("node")).agg(F.min(F.least("u", "v")).alias("label")), spark, "labels")
    total = lambda df: df.agg(F.sum(F.col("label").cast("decimal(38,0)"))).first()[0]
    before = total(labels)
    for _ in range(most_rounds):
        near = edges.join(labels, edges.v == labels.node).groupBy("u").agg(F.min("label").alias("near"))
        low = labels.join(near, labels.node == near.u, "left").select("node", F.least("label", "near").alias("label"))
        up = low.select(F.col("node").alias("via"), F.col("label").alias("jump"))
        labels = written(low.join(up, low.label == up.via, "left").select("node", F.least("label", "jump").alias("label")), spark, "labels")
        after = total(labels)
        if after == before:
            return labels
        before = after
    raise RuntimeError("components did not settle")


def _members(large: DataFrame) -> DataFrame:
    """(tile, a): who stays in which large tile.

    A similar set shares at least `margin` of an entry's tiles. With fewer large tiles than that, one of the shared ones
    is small and has met already. Otherwise the least shared tile, by size, is among the small ones or the first
    (large - margin + 1) of the large ones, for both sets alike, so the others can be left.
    """
    size = large.groupBy("tile").agg(F.count("*").alias("size"))
    own = Window.partitionBy("a", "band")
    ranked = large.join(size, "tile").select("tile", "a", F.count("*").over(own).alias("n"), "margin", F.row_number().over(own.orderBy("size", "tile")).alias("place"))
    return ranked.where("n >= margin and place <= n - margin + 1").select("tile", "a")


def _still_apart(members: DataFrame, labels: DataFrame) -> DataFrame:
    """(tile, a, c) of the large tiles whose members lie in more than one component c."""
    m = members.join(labels.withColumnRenamed("node", "a"), "a", "left").select("tile", "a", F.coalesce("label", "a").alias("c"))
    mixed = m.groupBy("tile").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.count("*").alias("size")).where("lo < hi")
    return m.join(mixed.select("tile", "size"), "tile")


def _cross_pairs(apart: DataFrame, maps: DataFrame, num: int, den: int, parts: int) -> DataFrame:
    """Pairs of different components in a tile that sizes and bitmaps leave open.

    A tile's members are cut into blocks; a task gets two blocks with their bitmaps and gives only the open pairs.
    """

    def tile_pairs(own, c, n_elements, blobs, left):
        short = min(map(len, blobs))
        bits = []
        for b in blobs:
            x = np.frombuffer(b, dtype=np.uint8)
            while len(x) > short:
                x = x[: len(x) // 2] | x[len(x) // 2 :]
            bits.append(x)
        bits = np.stack(bits).view(np.uint64)
        for i in range(len(own) - 1):
            rest = slice(i + 1, None)
            total = n_elements[i] + n_elements[rest]
            most = total * (den - num) // (den + num)
            open_ = (c[rest] != c[i]) & (np.abs(n_elements[rest] - n_elements[i]) <= most) & (own[rest] != own[i])
            if left is not None:
                open_ &= left[rest] != left[i]
            at = np.flatnonzero(open_)
            if len(at):
                differ = np.bitwise_count(bits[i + 1 + at] ^ bits[i]).sum(axis=1, dtype=np.int64)
                for j in at[differ <= most[at]] + i + 1:
                    yield min(own[i], own[j]), max(own[i], own[j])

    def meet(batches):
        key, group, found = None, [], set()

        def done():
            if len(group) > 1:
                own, c, sizes, blobs, mine = zip(*group)
                own, c, sizes = np.array(own), np.array(c), np.array(sizes, dtype=np.int64)
                found.update(tile_pairs(own, c, sizes, blobs, None if key[1] == key[2] else np.array(mine)))
            group.clear()

        def out():
            pairs = list(found)
            found.clear()
            return pa.RecordBatch.from_arrays([pa.array([int(a) for a, _ in pairs], pa.int64()), pa.array([int(b) for _, b in pairs], pa.int64())], names=["a", "b"])

        for batch in batches:
            for tile, i, j, *member in zip(*(batch.column(k).to_pylist() for k in range(8))):
                if (tile, i, j) != key:
                    done()
                    key = tile, i, j
                group.append(member)
            if len(found) > 100_000:
                yield out()
        done()
        yield out()

    at = apart.join(maps, apart.a == maps.set_id).withColumn("blocks", F.ceil(F.col("size") / MEMBERS).cast("int")).withColumn("own", F.pmod(F.xxhash64("a"), F.col("blocks")).cast("int"))
    sent = at.withColumn("k", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("tile", F.least("own", "k").alias("i"), F.greatest("own", "k").alias("j"), "a", "c", "n", "bits", "own")
    return sent.repartition(parts, "tile", "i", "j").sortWithinPartitions("tile", "i", "j").mapInArrow(meet, "a long, b long").distinct()


def text_sets(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", n: int = 5) -> DataFrame:
    """doc_id, set_id of every row, numbered as in jaccard_join."""
    return _summarise(pick(docs, doc_id=doc_id, text=text), n).select("doc_id", "set_id")


def jaccard_join(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, every_link: bool = False, pivot_rounds: int = 2, doc_id: str = "doc_id", text: str = "text"):
    """(classes, links): doc_id, n_shingles, set_id, component_id and root (a set of the component) for each row; and the verified links (a, b) between set ids.

    The links join every component; with every_link=True they are all pairs of different sets that reach num/den.
    """
    release_caches()  # what earlier operators left in the driver
    spark = docs.sparkSession
    rows = pick(docs, doc_id=doc_id, text=text)
    bands = Bands(num, den)
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), rows.rdd.getNumPartitions())
    summary = written(_summarise(rows, n), spark, "sets")
    reps = summary.where("n_shingles > 0 and doc_id is not null").groupBy("set_id").agg(F.min("doc_id").alias("doc_id"))
    known = rows.where("text is not null and doc_id is not null")
    tiles = written(_tiles(known, n, bands, parts), spark, "tiles")
    members = written(_members(tiles.where("kind = 2")), spark, "members")
    pairs = tiles.where("kind < 2")
    needed = pairs.select("a").union(pairs.select("b")).union(members.select("a")).distinct().withColumnRenamed("a", "set_id")
    maps = summary.join(needed, "set_id", "left_semi").groupBy("set_id").agg(F.first("n_shingles").alias("n"), F.first("bits").alias("bits"))
    maps = written(maps, spark, "bitmaps")
    links = None

    def compare(asked, seen=False):
        nonlocal links
        asked = written(asked, spark, "pairs")
        if asked.isEmpty():
            return False
        found = written(_compare(asked, known, reps, maps, n, num, den, parts, seen), spark, "links")
        links = found if links is None else links.union(found)
        return True

    empty = spark.createDataFrame([], "node long, label long")
    cross = lambda apart: _cross_pairs(apart, maps, num, den, parts)
    if every_link:
        alone = members.withColumn("c", F.col("a")).join(members.groupBy("tile").agg(F.count("*").alias("size")), "tile")
        compare(pairs.select("a", "b").distinct())
        compare(cross(alone), seen=True)
    else:
        # one of four pivots by the tile's number, so that the tiles of one group mostly agree on them
        pivots = members.groupBy("tile").agg(F.min_by("a", F.xxhash64("a", F.pmod("tile", F.lit(4)))).alias("p"))
        used = written(pivots.select(F.col("p").alias("a")).distinct().withColumn("used", F.lit(True)), spark, "pivots")
        turn = members.join(pivots, "tile").where("a != p").select(F.col("p").alias("a"), F.col("a").alias("b"))
        compare(tiles.where("kind = 0").select("a", "b").union(turn).distinct())
        labels = components(links) if links is not None else empty
        of = lambda side: labels.select(F.col("node").alias(side), F.col("label").alias(f"{side}_label"))
        rest = tiles.where("kind = 1").select("a", "b").distinct().join(of("a"), "a", "left").join(of("b"), "b", "left")
        more = rest.where(F.coalesce("a_label", "a") != F.coalesce("b_label", "b")).select("a", "b")
        for _ in range(pivot_rounds):
            apart = written(_still_apart(members, labels), spark, "apart")
            degree = (links if links is not None else spark.createDataFrame([], "a long, b long")).select(F.explode(F.array("a", "b")).alias("a")).groupBy("a").agg(F.count("*").alias("degree"))
            ranked = apart.join(degree, "a", "left").join(used, "a", "left")
            best = F.struct(F.coalesce("used", F.lit(False)), -F.coalesce("degree", F.lit(0)), F.xxhash64("a"))
            pivots = ranked.groupBy("tile").agg(F.min_by(F.struct("a", "c"), best).alias("p"))
            used = written(used.union(pivots.select("p.a", F.lit(True))).distinct(), spark, "pivots")
            turn = apart.join(pivots, "tile").where(F.col("c") != F.col("p.c")).select(F.col("p.a").alias("a"), F.col("a").alias("b"))
            if not compare((turn if more is None else turn.union(more)).distinct()):
                break
            more, labels = None, components(links) if links is not None else empty
        else:
            apart = written(_still_apart(members, labels), spark, "apart")
            if not apart.isEmpty():
                compare(cross(apart), seen=True)
    labels = components(links) if links is not None else empty
    sets = reps.join(labels, reps.set_id == labels.node, "left").select("set_id", "doc_id", F.coalesce("label", "set_id").alias("root"))
    least = sets.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    named = sets.join(least, "root").select("set_id", "component_id", "root")
    classes = summary.join(named, "set_id", "left").select("doc_id", "n_shingles", "set_id", F.when(F.col("doc_id").isNull(), F.lit(None)).when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"), "root")
    links = links if links is not None else spark.createDataFrame([], "a long, b long")
    return classes, links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
