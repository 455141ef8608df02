"""Registration, and common table expressions for the SQL twins (which compute from the raw tables only)."""

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}

CTES = {
    "typed": """typed AS (SELECT event_id, ts, user_id, event_type, value, CAST(json_extract(props, '$.k') AS INTEGER) AS k,
        CAST(json_extract(props, '$.k') AS INTEGER) AS campaign_id, CAST(json_extract(props, '$.k') AS INTEGER) % 10 AS advertiser_id, CAST(ts AS DATE) AS day
        FROM events WHERE event_type IN ('view', 'click', 'purchase', 'signup'))""",
    "wide": """wide AS (SELECT l_shipdate AS ship_ts, l_suppkey, sn.n_name AS s_nation, sr.r_name AS s_region, l_partkey, p_brand, p_type, o_custkey,
        cn.n_name AS c_nation, cr.r_name AS c_region, c_mktsegment, o_orderpriority, l_returnflag, l_linestatus, l_orderkey, l_linenumber,
        CAST(l_quantity AS BIGINT) AS qty, CAST(round(l_extendedprice * 100) AS BIGINT) AS gross_cents, 1::BIGINT AS n_lines,
        (l_returnflag = 'R')::BIGINT AS n_returned, (l_linestatus = 'F')::BIGINT AS n_filled
        FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey
        JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
        JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey)""",
    "kept": """kept AS (SELECT * FROM (SELECT *, lag(ts) OVER (PARTITION BY user_id, advertiser_id ORDER BY ts, event_id) AS before FROM typed WHERE event_type = 'click')
        WHERE before IS NULL OR ts - before > INTERVAL 7 DAY)""",
    "actions": """tagged AS (SELECT event_id, ts, user_id, advertiser_id, campaign_id, event_type = 'purchase' AS is_beacon FROM typed WHERE event_type IN ('view', 'purchase')),
        heights AS (SELECT *, sum(CASE WHEN is_beacon THEN -1 ELSE 1 END) OVER (PARTITION BY user_id, advertiser_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) + is_beacon::INT AS level FROM tagged),
        met AS (SELECT *, lag(event_id) OVER q AS impression_id, lag(ts) OVER q AS action_ts, lag(campaign_id) OVER q AS i_campaign, lag(is_beacon) OVER q AS b4 FROM heights WINDOW q AS (PARTITION BY user_id, advertiser_id, level ORDER BY ts, event_id)),
        actions AS (SELECT event_id AS beacon_id, impression_id, user_id, advertiser_id, i_campaign AS campaign_id, ts AS beacon_ts, action_ts FROM met WHERE is_beacon AND b4 = false AND ts - action_ts <= INTERVAL 7 DAY)""",
    "ads": """ads AS (SELECT day, advertiser_id, campaign_id, (event_type = 'view')::BIGINT AS impressions, (event_type = 'click')::BIGINT AS clicks, 0::BIGINT AS clicks_dedup, 0::BIGINT AS actions, CAST(round(value * 100) AS BIGINT) AS value_cents FROM typed
        UNION ALL SELECT day, advertiser_id, campaign_id, 0, 0, 1, 0, 0 FROM kept
        UNION ALL SELECT CAST(action_ts AS DATE), advertiser_id, campaign_id, 0, 0, 0, 1, 0 FROM actions)""",
}
NEEDS = {"kept": ("typed",), "actions": ("typed",), "ads": ("typed", "kept", "actions")}


def sql(body: str, *names: str, more: str = "") -> str:
    """`body` behind the named expressions and what they need; more: expressions of its own."""
    order: list[str] = []

    def add(n):
        for m in NEEDS.get(n, ()):
            add(m)
        if n not in order:
            order.append(n)

    for n in names:
        add(n)
    parts = [CTES[n] for n in order] + ([more] if more else [])
    recursive = "RECURSIVE " if "RECURSIVE" in more else ""
    return (f"WITH {recursive}" + ",\n".join(p.replace("RECURSIVE ", "") for p in parts) + "\n" if parts else "") + body


def query(text: str | None = None, name: str | None = None):
    """Registers a query (spark, sf_dir) under its function's name, with its SQL twin if there is one."""

    def put(f):
        key = name or f.__name__
        if key in QUERIES:
            raise KeyError(key)
        QUERIES[key] = f
        if text:
            SQL[key] = text
        return f

    return put
