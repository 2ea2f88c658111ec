"""Scans, joins, aggregates, windows, set operations, sorts and functions around the path methods, with SQL beside each.

Each entry is a query over the tables of a folder; `sql` is the same in DuckDB.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathunion.functions.nodes import KINDS, UNIT, decode_node, is_kind, node_id
from pathunion.measures.oracle import edges_cte
from pathunion.sources.catalog import EdgeCatalog
from pathunion.sources.formats import csv_json_roundtrip, sink_roundtrip, triples_roundtrip
from pathunion.sources.tables import read_table
from pathunion.sources.vocabulary import duck_rule

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return keep


def edges(s: SparkSession, d: str, *labels: str) -> DataFrame:
    return EdgeCatalog.of(s, d).edges(labels)


#: Edges that may be broadcast: 16 bytes each, 64 MB.
BROADCAST_EDGES = 4_000_000


def append(pairs: DataFrame, e: DataFrame, small: bool = False) -> DataFrame:
    """Pairs (src, dst) followed by edges: distinct (src, dst). small asks for a broadcast, given to edges that few."""
    right = e.select(F.col("src").alias("_mid"), F.col("dst").alias("_end"))
    small = small and right.limit(BROADCAST_EDGES + 1).count() <= BROADCAST_EDGES
    got = pairs.join(F.broadcast(right) if small else right, F.col("dst") == F.col("_mid"))
    return got.select("src", F.col("_end").alias("dst")).distinct()


def prepend(e: DataFrame, pairs: DataFrame) -> DataFrame:
    """Edges followed by pairs."""
    return append(e.select("src", "dst"), pairs)


def restrict_to(e: DataFrame, nodes: DataFrame) -> DataFrame:
    return e.join(nodes, e["src"] == nodes["node"], "left_semi")


def new_only(delta: DataFrame, visited: DataFrame, key: list[str]) -> DataFrame:
    return delta.join(visited, key, "left_anti")


def degrees(e: DataFrame) -> DataFrame:
    """(label, node, out_degree, in_degree)."""
    out = e.groupBy("label", F.col("src").alias("node")).agg(F.count("*").alias("out_degree"), F.lit(0).cast("long").alias("in_degree"))
    into = e.groupBy("label", F.col("dst").alias("node")).agg(F.lit(0).cast("long").alias("out_degree"), F.count("*").alias("in_degree"))
    return out.unionAll(into).groupBy("label", "node").agg(F.sum("out_degree").alias("out_degree"), F.sum("in_degree").alias("in_degree"))


def top_per_group(df: DataFrame, group: list[str], order: list, k: int) -> DataFrame:
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("_r") <= k).drop("_r")


def asof(left: DataFrame, right: DataFrame, by: str, at: str, tie: str, value: str) -> DataFrame:
    """Each left row with the last right value at or before it, without joining: one sort over both sides."""
    both = left.select(by, at, tie, F.lit(None).cast("long").alias("_v"), F.lit(1).alias("_side"))
    both = both.unionByName(right.select(by, at, tie, F.col(value).cast("long").alias("_v"), F.lit(0).alias("_side")))
    w = Window.partitionBy(by).orderBy(at, "_side", tie).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("found", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(by, at, tie, "found")


def cte(*labels: str) -> str:
    return "WITH " + edges_cte(set(labels))


def rule(label: str) -> str:
    return f"({duck_rule(label)})"


@query("SELECT c_custkey, c_nationkey, c_mktsegment FROM customer")
def scan_parquet(s, d):
    return read_table(s, d, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")


@query(f"SELECT src, 'locatedIn' AS label, dst FROM {rule('locatedIn')}")
def read_triples(s, d):
    return triples_roundtrip(edges(s, d, "locatedIn"))


@query(f"SELECT 'csv' AS fmt, src, 'livesIn' AS label, dst FROM {rule('livesIn')} UNION ALL SELECT 'json', src, 'livesIn', dst FROM {rule('livesIn')}")
def read_csv_json(s, d):
    return csv_json_roundtrip(edges(s, d, "livesIn"))


@query(f"{cte('livesIn', 'locatedIn', 'placed')} SELECT label, count(*) AS n FROM e GROUP BY label")
def sink_roundtrip_counts(s, d):
    return sink_roundtrip(edges(s, d, "livesIn", "locatedIn", "placed")).groupBy("label").agg(F.count("*").alias("n"))


@query(f"SELECT c_custkey, {3 * UNIT} + c_custkey AS node, 3 AS kind, c_custkey AS key FROM customer")
def node_pack(s, d):
    t = read_table(s, d, "customer").select("c_custkey", node_id("customer", F.col("c_custkey")).alias("node"))
    return t.select("c_custkey", "node", decode_node(F.col("node")).alias("x")).select("c_custkey", "node", "x.kind", "x.key")


@query(f"{cte('basedIn', 'livesIn', 'locatedIn')}, c AS (SELECT label, dense_rank() OVER (ORDER BY label) - 1 AS code FROM (SELECT DISTINCT label FROM e)) SELECT c.code::INT AS code, count(*) AS n FROM e JOIN c USING (label) GROUP BY c.code")
def label_encode(s, d):
    e = edges(s, d, "livesIn", "locatedIn", "basedIn")
    codes = e.select("label").distinct().withColumn("code", F.dense_rank().over(Window.partitionBy(F.lit(0)).orderBy("label")) - 1)
    return e.join(F.broadcast(codes), "label").groupBy("code").agg(F.count("*").alias("n"))  # one row for each label


@query(f"{cte('livesIn', 'basedIn')} SELECT src, label, dst FROM e")
def filter_labels(s, d):
    return edges(s, d, "livesIn", "basedIn", "placed").where(F.col("label").isin("livesIn", "basedIn"))


@query(f"{cte('locatedIn', 'basedIn')} SELECT src, label, dst FROM e WHERE dst BETWEEN {2 * UNIT} AND {3 * UNIT - 1}")
def filter_kind(s, d):
    return edges(s, d, "locatedIn", "basedIn").where(is_kind(F.col("dst"), "nation"))


@query("SELECT p_partkey, p_name, p_brand FROM part WHERE p_brand IS NOT DISTINCT FROM 'Brand#7' AND p_name LIKE '%a%'")
def filter_nullsafe(s, d):
    return read_table(s, d, "part").where(F.col("p_brand").eqNullSafe("Brand#7") & F.col("p_name").like("%a%")).select("p_partkey", "p_name", "p_brand")


@query(f"{cte('placed', 'contains')} SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src WHERE a.label = 'placed' AND b.label = 'contains'")
def join_append(s, d):
    return append(edges(s, d, "placed").select("src", "dst"), edges(s, d, "contains"))


@query(f"{cte('contains', 'ofBrand')} SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src WHERE a.label = 'contains' AND b.label = 'ofBrand'")
def join_prepend(s, d):
    return prepend(edges(s, d, "contains"), edges(s, d, "ofBrand").select("src", "dst"))


@query(f"{cte('livesIn', 'locatedIn')} SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src WHERE a.label = 'livesIn' AND b.label = 'locatedIn'")
def join_broadcast(s, d):
    """The containment label has one edge for each district and nation: at most a few hundred at any size."""
    return append(edges(s, d, "livesIn").select("src", "dst"), edges(s, d, "locatedIn"), small=True)


@query("SELECT h.hint, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey CROSS JOIN (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) h(hint) GROUP BY h.hint")
def join_hints(s, d):
    o, c = read_table(s, d, "orders").select("o_custkey"), read_table(s, d, "customer").select("c_custkey")
    out = None
    for h in ("broadcast", "merge", "shuffle_hash"):
        n = o.join(c.hint(h), o["o_custkey"] == c["c_custkey"]).groupBy(F.lit(h).alias("hint")).agg(F.count("*").alias("n"))
        out = n if out is None else out.unionAll(n)
    return out


@query(f"{cte('coUrgent', 'richer')} SELECT src, label, dst FROM e WHERE label = 'richer' AND src IN (SELECT dst FROM e WHERE label = 'coUrgent')")
def semi_reachable(s, d):
    return restrict_to(edges(s, d, "richer"), edges(s, d, "coUrgent").select(F.col("dst").alias("node")))


@query(f"{cte('nextBuyer', 'prevBuyer')} SELECT DISTINCT src, dst FROM e a WHERE label = 'nextBuyer' AND NOT EXISTS (SELECT 1 FROM e b WHERE b.label = 'prevBuyer' AND b.src = a.src AND b.dst = a.dst)")
def anti_visited(s, d):
    return new_only(edges(s, d, "nextBuyer").select("src", "dst"), edges(s, d, "prevBuyer").select("src", "dst"), ["src", "dst"]).distinct()


@query(f"SELECT c_custkey, count(x.src) AS n FROM customer LEFT JOIN {rule('coUrgent')} x ON x.src = {3 * UNIT} + c_custkey GROUP BY c_custkey")
def outer_degree(s, d):
    n = edges(s, d, "coUrgent").groupBy("src").agg(F.count("*").alias("n"))
    c = read_table(s, d, "customer").select("c_custkey", node_id("customer", F.col("c_custkey")).alias("src"))
    return c.join(n, "src", "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@query("WITH n AS (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) SELECT a.k AS a, b.k AS b FROM n a JOIN n b ON a.n < b.n")
def join_theta(s, d):
    """One row for each nation on both sides: a bounded nested loop."""
    n = read_table(s, d, "customer").groupBy("c_nationkey").agg(F.count("*").alias("n"))
    a, b = n.select(F.col("c_nationkey").alias("a"), F.col("n").alias("na")), n.select(F.col("c_nationkey").alias("b"), F.col("n").alias("nb"))
    return a.join(b, F.col("na") < F.col("nb")).select("a", "b")


@query("SELECT a.o_orderkey AS first, b.o_orderkey AS second FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND abs(date_diff('day', a.o_orderdate::DATE, b.o_orderdate::DATE)) <= 3")
def join_interval(s, d):
    o = read_table(s, d, "orders").select("o_custkey", "o_orderkey", F.to_date("o_orderdate").alias("day"))
    a, b = o.select("o_custkey", F.col("o_orderkey").alias("first"), F.col("day").alias("d1")), o.select("o_custkey", F.col("o_orderkey").alias("second"), F.col("day").alias("d2"))
    return a.join(b, "o_custkey").where((F.col("first") < F.col("second")) & (F.abs(F.date_diff("d1", "d2")) <= 3)).select("first", "second")


@query("SELECT p.user_id, p.ts, p.event_id, (SELECT v.event_id FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS found FROM events p WHERE p.event_type = 'purchase'")
def join_asof(s, d):
    e = read_table(s, d, "events")
    return asof(e.where("event_type = 'purchase'"), e.where("event_type = 'view'"), "user_id", "ts", "event_id", "event_id")


@query(f"{cte('livesIn', 'dealsWith')} SELECT label, node, sum(o)::BIGINT AS out_degree, sum(i)::BIGINT AS in_degree FROM (SELECT label, src AS node, 1 AS o, 0 AS i FROM e UNION ALL SELECT label, dst, 0, 1 FROM e) GROUP BY label, node")
def agg_degree(s, d):
    return degrees(edges(s, d, "livesIn", "dealsWith"))


@query(f"{cte('livesIn', 'dealsWith', 'nextBuyer')} SELECT label, count(DISTINCT dst) AS targets FROM e GROUP BY label")
def agg_distinct(s, d):
    return edges(s, d, "livesIn", "dealsWith", "nextBuyer").groupBy("label").agg(F.count_distinct("dst").alias("targets"))


@query()
def agg_approx(s, d):
    return edges(s, d, "livesIn", "dealsWith", "nextBuyer").groupBy("label").agg(F.approx_count_distinct("dst").alias("targets"))


@query("SELECT n_regionkey, n_nationkey, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)")
def agg_rollup(s, d):
    return read_table(s, d, "customer").join(read_table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "n_nationkey").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(s, d):
    return read_table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def agg_grouping_sets(s, d):
    return s.sql("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM {customer} GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())", customer=read_table(s, d, "customer"))


@query(f"{cte('coUrgent', 'richer', 'segLeader')} SELECT src, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM e GROUP BY src")
def agg_labels(s, d):
    return edges(s, d, "coUrgent", "richer", "segLeader").groupBy("src").agg(F.array_join(F.sort_array(F.collect_set("label")), ",").alias("labels"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY user_id")
def agg_pivot(s, d):
    p = read_table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase", "view"]).agg(F.count("event_id"))
    return p.select("user_id", *[F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c) for c in ("click", "purchase", "view")])


@query("SELECT o_custkey, count(*) FILTER (o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (o_orderstatus = 'F') AS done FROM orders GROUP BY o_custkey")
def agg_filtered(s, d):
    return read_table(s, d, "orders").groupBy("o_custkey").agg(F.count_if(F.col("o_orderpriority") == "1-URGENT").alias("urgent"), F.count_if(F.col("o_orderstatus") == "F").alias("done"))


@query("SELECT * FROM (SELECT o_orderkey, lead(o_custkey) OVER w AS next_buyer, lag(o_custkey) OVER w AS prev_buyer FROM orders WINDOW w AS (PARTITION BY o_orderdate ORDER BY o_orderkey))")
def win_next(s, d):
    w = Window.partitionBy("o_orderdate").orderBy("o_orderkey")
    return read_table(s, d, "orders").select("o_orderkey", F.lead("o_custkey").over(w).alias("next_buyer"), F.lag("o_custkey").over(w).alias("prev_buyer"))


@query("SELECT c_custkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey), v AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
def win_rank(s, d):
    w, v = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"), Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    return read_table(s, d, "customer").select("c_custkey", *[f.over(x).cast("long").alias(n) for f, x, n in ((F.row_number(), w, "rn"), (F.rank(), v, "rk"), (F.dense_rank(), v, "dr"), (F.ntile(4), w, "quarter"))])


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS so_far FROM orders")
def win_rows(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return read_table(s, d, "orders").select("o_orderkey", F.count("*").over(w).alias("so_far"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1970-01-01', o_orderdate::DATE) RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS last_month FROM orders")
def win_range(s, d):
    w = Window.partitionBy("o_custkey").orderBy("_day").rangeBetween(-30, 0)
    return read_table(s, d, "orders").withColumn("_day", F.unix_date(F.to_date("o_orderdate"))).select("o_orderkey", F.count("*").over(w).alias("last_month"))


@query("SELECT c_custkey, first_value(c_custkey) OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS leader FROM customer")
def win_leader(s, d):
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return read_table(s, d, "customer").select("c_custkey", F.first("c_custkey").over(w).alias("leader"))


@query(f"{cte('livesIn', 'locatedIn')} SELECT label, src, dst FROM e ORDER BY label, src, dst LIMIT 50 OFFSET 10")
def sort_total(s, d):
    return edges(s, d, "livesIn", "locatedIn").select("label", "src", "dst").orderBy("label", "src", "dst").offset(10).limit(50)


@query(f"SELECT dst AS node, count(*) AS n FROM {rule('contains')} GROUP BY dst ORDER BY n DESC, node LIMIT 10")
def topk_degree(s, d):
    return edges(s, d, "contains").groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "node").limit(10)


@query("SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 2")
def topk_group(s, d):
    return top_per_group(read_table(s, d, "customer"), ["c_nationkey"], [F.desc("c_acctbal"), "c_custkey"], 2).select("c_nationkey", "c_custkey")


@query(f"SELECT src, dst FROM {rule('richer')} UNION SELECT src, dst FROM {rule('segLeader')}")
def union_distinct(s, d):
    return edges(s, d, "richer").select("src", "dst").unionByName(edges(s, d, "segLeader").select("src", "dst")).distinct()


@query(f"SELECT 0 AS q, src, dst FROM {rule('richer')} UNION ALL SELECT 1, src, dst FROM {rule('segLeader')}")
def union_all(s, d):
    return edges(s, d, "richer").select(F.lit(0).alias("q"), "src", "dst").unionAll(edges(s, d, "segLeader").select(F.lit(1).alias("q"), "src", "dst"))


@query(f"SELECT src, dst FROM {rule('nextBuyer')} INTERSECT SELECT src, dst FROM {rule('prevBuyer')}")
def intersect_paths(s, d):
    return edges(s, d, "nextBuyer").select("src", "dst").intersect(edges(s, d, "prevBuyer").select("src", "dst"))


@query(f"SELECT src, dst FROM {rule('nextBuyer')} EXCEPT SELECT src, dst FROM {rule('coUrgent')}")
def except_paths(s, d):
    return edges(s, d, "nextBuyer").select("src", "dst").subtract(edges(s, d, "coUrgent").select("src", "dst"))


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]+)', 1) AS host, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1))::BIGINT AS links FROM pages")
def fn_url(s, d):
    return read_table(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.regexp_extract("url", "://([^/?#]+)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).cast("long").alias("links"))


@query("SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS age, (o_orderdate::DATE + INTERVAL 30 DAY)::DATE AS due FROM orders")
def fn_dates(s, d):
    t = F.to_date("o_orderdate")
    return read_table(s, d, "orders").select("o_orderkey", F.trunc(t, "month").alias("month"), F.date_diff(t, F.lit("1992-01-01").cast("date")).cast("long").alias("age"), F.date_add(t, 30).alias("due"))


@query("SELECT e.vec_id, round(list_cosine_similarity(e.embedding::DOUBLE[], f.embedding::DOUBLE[]), 6) AS cos FROM embeddings e JOIN (SELECT label, arg_min(embedding, vec_id) AS embedding FROM embeddings GROUP BY label) f USING (label)")
def fn_cosine(s, d):
    """Every vector with the first one of its label."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda t, z: t + z)
    v = read_table(s, d, "embeddings")
    first = v.groupBy("label").agg(F.min_by("embedding", "vec_id").alias("y"))
    return v.join(first, "label").select("vec_id", F.round(dot(F.col("embedding"), F.col("y")) / F.sqrt(dot(F.col("embedding"), F.col("embedding")) * dot(F.col("y"), F.col("y"))), 6).alias("cos"))


@query("SELECT conv_id, string_agg(upper(substr(role, 1, 1)), '' ORDER BY turn) AS word, count(*) FILTER (role = 'user') AS users FROM conversations GROUP BY conv_id")
def fn_arrays(s, d):
    roles = F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"])
    c = read_table(s, d, "conversations").groupBy("conv_id").agg(roles.alias("roles"))
    return c.select("conv_id", F.array_join(F.transform("roles", lambda r: F.upper(F.substring(r, 1, 1))), "").alias("word"), F.size(F.filter("roles", lambda r: r == "user")).cast("long").alias("users"))


@query(f"{cte('livesIn', 'richer', 'poorer')} SELECT label, count(*) AS n FROM e GROUP BY label")
def fn_map(s, d):
    counts = edges(s, d, "livesIn", "richer", "poorer").groupBy("label").agg(F.count("*").alias("n"))
    m = counts.groupBy(F.lit(1).alias("k")).agg(F.map_from_entries(F.collect_list(F.struct("label", "n"))).alias("m"))  # one entry a label
    return m.select(F.explode("m").alias("label", "n"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def fn_json(s, d):
    return read_table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS band, coalesce(nullif(c_mktsegment, 'BUILDING'), 'other') AS seg FROM customer")
def fn_case(s, d):
    b = F.col("c_acctbal")
    return read_table(s, d, "customer").select("c_custkey", F.when(b < 0, "debt").when(b < 5000, "low").otherwise("high").alias("band"), F.coalesce(F.nullif(F.col("c_mktsegment"), F.lit("BUILDING")), F.lit("other")).alias("seg"))


@query(f"SELECT dst AS nation, count(*) AS n FROM {rule('basedIn')} WHERE dst >= {2 * UNIT + 5} GROUP BY dst")
def sql_views(s, d):
    return s.sql("SELECT dst AS nation, count(*) AS n FROM {e} WHERE dst >= :least GROUP BY dst", args={"least": KINDS["nation"] * UNIT + 5}, e=edges(s, d, "basedIn"))


def relational_queries() -> tuple[dict, dict]:
    return dict(QUERIES), dict(SQL)
