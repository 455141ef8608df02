"""Secret scanning with DataFrame functions only, and multipart credential linking by an interval join.

Base kinds are reported always. Weak parts (identifiers, bare secrets, endpoints) are reported only when
complementary parts lie within one scope: an identifier and a secret at most `scope` code points apart, and any
endpoint as near to that secret. Parts are linked by an equi-join on (document, block of the text) with the exact
distance as a condition, so no document pairs all its parts.

Defined cases: null text is empty and has no spans; repeated rows get the same spans each; a null doc_id is kept;
offsets are code points, end exclusive; an empty table gives an empty result; other columns are ignored.
"""

from pyspark.sql import Column, DataFrame, functions as F

from .common import pick, running, written

#: Base patterns, in the order in which kinds of one start are listed. (pattern, group whose length counts, least length)
BASE = {
    "assign": (r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 6),
    "access": (r"AKIA[A-Z0-9]+", 0, 20),
    # a greedy run of 24 or more, which is what dropping the shorter runs leaves
    "hex": (r"[0-9a-f]{24,}", 0, 24),
}
#: Parts that mean little alone.
WEAK = {
    "weak_id": (r"(?:\bA[KS]IA[A-Z0-9]{8,}|(?i:\b(?:client|account|user|tenant|access)[_-]?(?:key[_-]?)?id)[\"']?\x20*[:=]\x20*[\"']?[A-Za-z0-9_.@-]{4,})", 0, 1),
    "weak_secret": (r"(?<![A-Za-z0-9+/=_-])(?=[A-Za-z0-9+/]*[0-9])(?=[A-Za-z0-9+/]*[a-z])(?=[A-Za-z0-9+/]*[A-Z])[A-Za-z0-9+/]{20,}={0,2}", 0, 1),
    "endpoint": (r"\b(?:https?|postgres(?:ql)?|mysql|mongodb|redis|amqps?)://[A-Za-z0-9._~:/?#@!$&()*+,;=%-]+", 0, 1),
}
ROLE = {"assign": "secret", "access": "identifier", "hex": "secret", "weak_id": "identifier", "weak_secret": "secret", "endpoint": "endpoint"}
KINDS = [*BASE, *WEAK]
SPAN = "array<struct<start:int,rank:int,end:int>>"
#: Stands around matches while a text is cut; in the text itself it is first replaced by a neighbour that no pattern matches either.
MARK, OTHER = "\x01", "\x02"


def spans_of(text: Column, kind: str) -> Column:
    """Leftmost non-overlapping matches of one kind as (start, rank of the kind, end)."""
    pattern, group, least = (BASE | WEAK)[kind]
    parts = F.split(F.regexp_replace(F.translate(text, MARK, OTHER), pattern, f"{MARK}$0{MARK}"), MARK)
    none = F.expr(f"cast(array() as {SPAN})")

    def step(state, part):
        end = state["at"] + F.length(part)
        span = F.struct(state["at"].alias("start"), F.lit(KINDS.index(kind)).alias("rank"), end.alias("end"))
        keep = state["inside"] & (F.length(F.regexp_extract(part, pattern, group)) >= least)
        return F.struct(end.alias("at"), (~state["inside"]).alias("inside")), F.when(keep, F.array(span)).otherwise(none)

    start = F.struct(F.lit(0).alias("at"), F.lit(False).alias("inside"))
    return F.when(text.rlike(pattern), running(parts, start, step, none)).otherwise(none)


def _blocks(parts: DataFrame, scope: int, reach: int) -> DataFrame:
    first, last = F.floor((F.col("start") - reach) / scope), F.floor((F.col("end") + reach) / scope)
    return parts.withColumn("block", F.explode(F.sequence(first, last)))


def _near(left: DataFrame, right: DataFrame, scope: int) -> DataFrame:
    """Pairs of parts of one document at most `scope` apart."""
    a, b = _blocks(left, scope, scope).alias("a"), _blocks(right, scope, 0).alias("b")
    same = F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.digest") == F.col("b.digest")) & (F.col("a.block") == F.col("b.block"))
    return a.join(b, same & (F.col("b.start") <= F.col("a.end") + scope) & (F.col("b.end") >= F.col("a.start") - scope))


def find_secrets(docs: DataFrame, scope: int = 200, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, digest (of the text), base and linked: arrays of (start, rank in KINDS, end), sorted."""
    rows = pick(docs, doc_id=doc_id, text=text).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    base = F.array_sort(F.concat(*[spans_of(F.col("text"), k) for k in BASE]))
    weak = F.concat(*[spans_of(F.col("text"), k) for k in WEAK])
    found = rows.select("doc_id", F.xxhash64("text").alias("digest"), base.alias("base"), weak.alias("weak"))
    # weak parts that a base span already covers say nothing new
    alone = F.filter("weak", lambda w: ~F.exists("base", lambda b: (b["start"] < w["end"]) & (w["start"] < b["end"])))
    found = written(found.withColumn("weak", alone), docs.sparkSession, "secret-spans")

    role = F.create_map(*[F.lit(x) for i, k in enumerate(KINDS) for x in (i, ROLE[k])])
    parts = found.where(F.size("weak") > 0).select("doc_id", "digest", F.explode(F.concat("base", "weak")).alias("s")).select("doc_id", "digest", "s.*", role[F.col("s.rank")].alias("role")).distinct()
    of = lambda r: parts.where(F.col("role") == r)
    pairs = _near(of("identifier"), of("secret"), scope)
    side = lambda df, x: df.select(*[F.col(f"{x}.{c}").alias(c) for c in ("doc_id", "digest", "start", "rank", "end", "role")])
    secrets = side(pairs, "b").distinct()
    linked = side(pairs, "a").union(secrets).union(side(_near(secrets, of("endpoint"), scope), "b")).where(F.col("rank") >= len(BASE)).distinct()
    linked = linked.groupBy("doc_id", "digest").agg(F.array_sort(F.collect_list(F.struct("start", "rank", "end"))).alias("linked"))
    d, x = found.select("doc_id", "digest", "base").alias("d"), linked.alias("x")
    both = d.join(x, F.col("d.doc_id").eqNullSafe(F.col("x.doc_id")) & (F.col("d.digest") == F.col("x.digest")), "left")
    return both.select("d.doc_id", "d.digest", "d.base", F.coalesce("x.linked", F.expr(f"cast(array() as {SPAN})")).alias("linked"))


def described(spans: Column) -> Column:
    """kind:start:end, comma-joined, of an array of spans."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["rank"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def redact(text: Column, spans: Column, sign: str = "[SECRET]") -> Column:
    """The text with every span (sorted by start; overlaps count as one) replaced by a sign."""
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc, s):
        fresh = s["start"] >= acc["at"]
        head = F.substring(text, acc["at"] + 1, F.greatest(s["start"] - acc["at"], F.lit(0)))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(fresh, F.concat(acc["out"], head, F.lit(sign))).otherwise(acc["out"]).alias("out"))

    return F.when(F.size(spans) == 0, text).otherwise(F.aggregate(spans, start, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text)))))


def redact_secrets(docs: DataFrame, scope: int = 200, doc_id: str = "doc_id", text: str = "text", sign: str = "[SECRET]", broadcast_rows: int = 100_000) -> DataFrame:
    """The rows of docs with all base spans and linked identifiers and secrets in their texts replaced by a sign."""
    found = find_secrets(docs, scope, doc_id, text)
    kept = [i for i, k in enumerate(KINDS) if ROLE[k] != "endpoint"]
    spans = F.array_sort(F.concat("base", F.filter("linked", lambda s: s["rank"].isin(kept))))
    dirty = written(found.where(F.size("base") + F.size("linked") > 0).select(F.col("doc_id").alias("_id"), F.col("digest").alias("_digest"), spans.alias("_spans")).distinct(), docs.sparkSession, "dirty")
    few = dirty.count() <= broadcast_rows
    body = F.coalesce(docs[text].cast("string"), F.lit(""))
    both = docs.join(F.broadcast(dirty) if few else dirty, docs[doc_id].cast("long").eqNullSafe(dirty["_id"]) & (F.xxhash64(body) == dirty["_digest"]), "left")
    clean = F.when(dirty["_spans"].isNull(), docs[text]).otherwise(redact(docs[text], dirty["_spans"], sign)).alias(text)
    return both.select(*[clean if c == text else docs[c] for c in docs.columns])
