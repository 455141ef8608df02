"""SQL twins of those queries that DuckDB can express over whole tables."""

from . import chat_format

_LOWER = "translate(coalesce({0}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = f"words AS (SELECT doc_id, regexp_extract_all({_LOWER.format('text')}, '[^\\x20\\x09-\\x0D]+') AS w FROM documents)"

OP1 = f"""WITH RECURSIVE {_WORDS},
shingles AS (SELECT DISTINCT doc_id, CASE WHEN len(w) >= 5 THEN w[i : i + 4] ELSE w END AS s FROM words, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS t(i) WHERE len(w) > 0),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT x, y FROM shared JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * c >= 80 * (p.n + q.n - c)),
edges AS (SELECT x AS u, y AS v FROM links UNION ALL SELECT y, x FROM links),
reach AS (SELECT doc_id, doc_id AS c FROM documents UNION SELECT e.v, r.c FROM reach r JOIN edges e ON e.u = r.doc_id)
SELECT doc_id, coalesce(any_value(n), 0) AS n_shingles, min(c) AS component_id FROM reach LEFT JOIN sizes USING (doc_id) GROUP BY doc_id"""


def _escaped(x: str) -> str:
    out = f"replace({x}, '\\', '\\\\')"
    for c in chat_format.CONTROLS:
        out = f"replace({out}, '{c}', '{c[0]}\\{c[1:]}')"
    return out


_RUN = sum(map(len, (chat_format.TURN, chat_format.TEXT, chat_format.END)))
OP2 = f"""WITH rows_ AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
marked AS (SELECT *, (role IS DISTINCT FROM lag(role) OVER q)::INT AS fresh FROM rows_ WINDOW q AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text))
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
    CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
    CAST(sum(length({_escaped('text')}) + CASE WHEN fresh = 1 THEN {_RUN} + length({_escaped('role')}) ELSE {len(chat_format.PART)} END) AS BIGINT) AS formatted_chars
FROM marked GROUP BY conv_id"""

OP5 = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS q FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
scored AS (SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.q) = len(b.q) WHERE a.vec_id % 50 = 0)
SELECT query_id, r::INT AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM scored) WHERE r <= 5"""

_TERMS = "'[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'"
OP6 = f"""WITH docs AS (SELECT doc_id, regexp_extract_all({_LOWER.format('text')}, {_TERMS}) AS w FROM documents),
items AS (SELECT item_id, regexp_extract_all({_LOWER.format('text')}, {_TERMS}) AS w FROM benchmark WHERE item_id IS NOT NULL),
windows AS (SELECT DISTINCT item_id, w[i : i + 9] AS s FROM items, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS t(i) WHERE len(w) > 0),
found AS (SELECT doc_id, i, len(s) AS n, item_id FROM (SELECT doc_id, i, w[i : i + n - 1] AS s FROM docs, (SELECT DISTINCT len(s) AS n FROM windows), unnest(range(1, len(w) - n + 2)) AS t(i)) JOIN windows USING (s)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM found) GROUP BY doc_id),
named AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM found GROUP BY doc_id)
SELECT doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM docs LEFT JOIN hit USING (doc_id) LEFT JOIN named USING (doc_id)"""

SQL = {"op1_ngram_jaccard_join": OP1, "op2_chat_formatting": OP2, "op5_exact_top_k": OP5, "op6_benchmark_decontamination": OP6}
