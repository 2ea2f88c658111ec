"""Edge labels over the given tables: one rule each, in SQL that Spark and DuckDB both read.

No rule has a window without a partition key, and none joins on a low-cardinality key. Rules whose windows can hold a
large part of a table (`catalog.ORDERED`) are DataFrame code on Spark's side; their SQL here is DuckDB's.
"""

from __future__ import annotations

from pathunion.functions.nodes import KINDS, TURNS, UNIT


def _n(kind: str, key: str) -> str:
    return f"{KINDS[kind] * UNIT} + {key}"


def _turn(turn: str) -> str:
    """A turn's node; numbers that its conversation has no room for raise."""
    room = f"CASE WHEN {turn} BETWEEN 0 AND {TURNS - 1} THEN {turn} ELSE <raise>('a turn outside 0 to {TURNS - 1} has no node') END"
    return _n("turn", f"conv_id * {TURNS} + CAST({room} AS BIGINT)")


def _next(src: str, order: str, where: str = "", fn: str = "lead") -> str:
    return f"""SELECT DISTINCT {_n("customer", "o_custkey")} AS src, {_n("customer", "other")} AS dst FROM (
      SELECT o_custkey, {fn}(o_custkey) OVER (PARTITION BY {src} ORDER BY {order}) AS other FROM {{orders}} {where}) t
      WHERE other IS NOT NULL AND other <> o_custkey"""


_TRADE = """SELECT c_nationkey AS a, s_nationkey AS b, count(*) AS n FROM {lineitem}
      JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey
      WHERE c_nationkey <> s_nationkey GROUP BY c_nationkey, s_nationkey"""
_TOP2 = f"SELECT a, b FROM (SELECT a, b, row_number() OVER (PARTITION BY a ORDER BY n DESC, b) AS r FROM ({_TRADE}) t1) t2 WHERE r <= 2"
_DISTRICT = "c_nationkey * 10 + c_custkey % 10"
_TYPES = ("click", "error", "purchase", "signup", "view")
_ROLES = ("system", "user", "assistant")

#: label -> SQL with columns src and dst; tables in braces.
RULES: dict[str, str] = {
    "livesIn": f"SELECT {_n('customer', 'c_custkey')} AS src, {_n('district', _DISTRICT)} AS dst FROM {{customer}}",
    "locatedIn": f"""SELECT DISTINCT {_n("district", _DISTRICT)} AS src, {_n("nation", "c_nationkey")} AS dst FROM {{customer}}
      UNION ALL SELECT {_n("nation", "n_nationkey")} AS src, {_n("region", "n_regionkey")} AS dst FROM {{nation}}""",
    "dealsWith": f"""SELECT DISTINCT {_n("nation", "x")} AS src, {_n("nation", "y")} AS dst FROM (
      SELECT a AS x, b AS y FROM ({_TOP2}) t3 UNION ALL SELECT b AS x, a AS y FROM ({_TOP2}) t4) t5""",
    "coUrgent": _next("CAST(o_orderdate AS DATE)", "o_orderkey", "WHERE o_orderpriority = '1-URGENT'"),
    "nextBuyer": _next("CAST(o_orderdate AS DATE)", "o_orderkey"),
    "prevBuyer": _next("CAST(o_orderdate AS DATE)", "o_orderkey", fn="lag"),
    **{
        label: f"""SELECT {_n("customer", "c_custkey")} AS src, {_n("customer", "other")} AS dst FROM (SELECT c_custkey,
      {fn}(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS other FROM {{customer}}) t WHERE other IS NOT NULL"""
        for label, fn in (("richer", "lead"), ("poorer", "lag"))
    },
    "segLeader": f"""SELECT {_n("customer", "c_custkey")} AS src, {_n("customer", "other")} AS dst FROM (SELECT c_custkey,
      first_value(c_custkey) OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS other FROM {{customer}}) t
      WHERE other <> c_custkey""",
    "placed": f"SELECT {_n('customer', 'o_custkey')} AS src, {_n('order', 'o_orderkey')} AS dst FROM {{orders}}",
    "contains": f"SELECT DISTINCT {_n('order', 'l_orderkey')} AS src, {_n('part', 'l_partkey')} AS dst FROM {{lineitem}}",
    "shippedBy": f"SELECT DISTINCT {_n('order', 'l_orderkey')} AS src, {_n('supplier', 'l_suppkey')} AS dst FROM {{lineitem}}",
    "supplies": f"SELECT DISTINCT {_n('supplier', 'l_suppkey')} AS src, {_n('part', 'l_partkey')} AS dst FROM {{lineitem}}",
    "basedIn": f"SELECT {_n('supplier', 's_suppkey')} AS src, {_n('nation', 's_nationkey')} AS dst FROM {{supplier}}",
    "ofBrand": f"SELECT {_n('part', 'p_partkey')} AS src, {_n('brand', 'CAST(substr(p_brand, 7) AS BIGINT)')} AS dst FROM {{part}}",
    **{
        f"then_{t}": f"""SELECT {_n("event", "event_id")} AS src, {_n("event", "other")} AS dst FROM (SELECT event_id,
      lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS other, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS kind
      FROM {{events}}) t WHERE kind = '{t}'"""
        for t in _TYPES
    },
    **{f"did_{t}": f"SELECT {_n('user', 'user_id')} AS src, {_n('event', 'event_id')} AS dst FROM {{events}} WHERE event_type = '{t}'" for t in _TYPES},
    **{
        f"reply_{r}": f"""SELECT {_turn("turn")} AS src, {_turn("other")} AS dst FROM (SELECT conv_id, turn,
      lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS other, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS kind
      FROM {{conversations}}) t WHERE kind = '{r}'"""
        for r in _ROLES
    },
    "linksTo": f"""SELECT DISTINCT {_n("page", "page_id")} AS src, -1 - <hash> AS dst FROM (
      SELECT page_id, <each>(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS h FROM {{pages}}) t""",
    "sameText": f"""SELECT {_n("document", "doc_id")} AS src, {_n("document", "other")} AS dst FROM (SELECT doc_id,
      lead(doc_id) OVER (PARTITION BY md5(text) ORDER BY doc_id) AS other FROM {{documents}} WHERE text IS NOT NULL) t WHERE other IS NOT NULL""",
    "judged_good": f"SELECT DISTINCT {_n('document', 'doc_id')} AS src, {_n('document', 'doc_id')} AS dst FROM {{labels}} WHERE quality = 1",
    "judged_toxic": f"SELECT DISTINCT {_n('document', 'doc_id')} AS src, {_n('document', 'doc_id')} AS dst FROM {{labels}} WHERE toxic = 1",
}
_SPARK = {"<each>": "explode", "<hash>": "CAST(conv(substr(md5(h), 1, 15), 16, 10) AS BIGINT)", "<raise>": "raise_error"}
_DUCK = {"<each>": "unnest", "<hash>": "CAST(('0x' || substr(md5(h), 1, 15)) AS BIGINT)", "<raise>": "error"}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def _filled(sql: str, engine: dict[str, str]) -> str:
    for k, v in engine.items():
        sql = sql.replace(k, v)
    return sql


def spark_rule(label: str) -> tuple[str, list[str]]:
    """(SQL with tables in braces, the tables)."""
    sql = _filled(RULES[label], _SPARK)
    return sql, [t for t in TABLES if "{" + t + "}" in sql]


def duck_rule(label: str) -> str:
    sql = _filled(RULES[label], _DUCK)
    for t in TABLES:
        sql = sql.replace("{" + t + "}", t)
    return sql
