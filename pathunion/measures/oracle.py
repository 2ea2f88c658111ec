"""SQL for DuckDB that answers path queries and counts walks independently, by recursion over (start, node, state)."""

from __future__ import annotations

from pathunion.automata.fa import minimal_dfa
from pathunion.lang.ast import Const, Expr, PathQuery, Var, factors, inverted
from pathunion.sources.vocabulary import RULES, _n, duck_rule


#: The label that no rule shared with Spark defines: the three nearest vectors of one label, ties by id.
NEAR = f"""SELECT {_n("vector", "a")} AS src, {_n("vector", "b")} AS dst FROM (
      SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY list_dot_product(x.v, y.v) / sqrt(list_dot_product(x.v, x.v) * list_dot_product(y.v, y.v)) DESC, y.vec_id) AS r
      FROM (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings) x JOIN (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings) y
      ON x.label = y.label AND x.vec_id <> y.vec_id) n WHERE r <= 3"""


def edges_cte(symbols: set[str]) -> str:
    parts = []
    for s in sorted(symbols):
        label = s.lstrip("^")
        a, b = ("dst", "src") if s.startswith("^") else ("src", "dst")
        if label in RULES or label == "near":
            rule = NEAR if label == "near" else duck_rule(label)
            parts.append(f"SELECT {a} AS src, '{s}' AS label, {b} AS dst FROM ({rule}) r_{len(parts)}")
    parts = parts or ["SELECT 0::BIGINT AS src, '' AS label, 0::BIGINT AS dst WHERE false"]
    return "e AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"


def search_ctes(queries: dict[str, PathQuery]) -> str:
    """WITH clauses: e (edges), d (moves with the query's name), f (name, s, t, q) reached from every start."""
    symbols, moves, starts = set(), [], []
    for name, q in queries.items():
        dfa = minimal_dfa(q.expr)
        symbols |= set(dfa.alphabet)
        moves += [(name, a, x, b) for a, x, b in dfa.moves]
        first = sorted({x for a, x, _ in dfa.moves if a == dfa.start})
        only = f" AND src = {q.start.node}" if isinstance(q.start, Const) else ""
        starts.append(f"SELECT DISTINCT '{name}' AS n, src AS s, src AS t, 0 AS q FROM e WHERE label IN ({', '.join(repr(x) for x in first) or 'NULL'}){only}")
    values = ", ".join(f"('{n}', {a}, '{x}', {b})" for n, a, x, b in moves)
    return (
        f"WITH RECURSIVE {edges_cte(symbols)}, d(n, a, label, b) AS (VALUES {values}), f(n, s, t, q) AS ({' UNION ALL '.join(starts)} "
        "UNION SELECT f.n, f.s, e.dst, d.b FROM f JOIN d ON d.n = f.n AND d.a = f.q JOIN e ON e.label = d.label AND e.src = f.t)"
    )


def accepted(queries: dict[str, PathQuery]) -> str:
    out = []
    for name, q in queries.items():
        dfa = minimal_dfa(q.expr)
        states = ", ".join(str(s) for s in sorted(dfa.accept) if s or any(m[2] == 0 for m in dfa.moves))
        bound = f" AND t = {q.end.node}" if isinstance(q.end, Const) else ""
        out.append(f"(n = '{name}' AND q IN ({states}){bound})")
    return " OR ".join(out)


def answers_sql(queries: dict[str, PathQuery]) -> str:
    return f"{search_ctes(queries)} SELECT DISTINCT s AS src, t AS dst FROM f WHERE {accepted(queries)}"


def counts_sql(queries: dict[str, PathQuery]) -> str:
    """(query, pairs)"""
    names = ", ".join(f"('{n}')" for n in queries)
    return f"{search_ctes(queries)} SELECT v.n AS query, count(DISTINCT (s, t))::BIGINT AS pairs FROM (VALUES {names}) v(n) LEFT JOIN f ON f.n = v.n AND ({accepted(queries).replace('(n =', '(f.n =')}) GROUP BY v.n"


def walks_sql(queries: dict[str, PathQuery]) -> str:
    """(query, walks, pairs) of pipelined forward plans: matching edges of each distinct tuple."""
    names = ", ".join(f"('{n}')" for n in queries)
    return (
        f"{search_ctes(queries)}, w AS (SELECT f.n, count(*) AS walks FROM f JOIN d ON d.n = f.n AND d.a = f.q JOIN e ON e.label = d.label AND e.src = f.t GROUP BY f.n), "
        f"p AS (SELECT n, count(DISTINCT (s, t)) AS pairs FROM f WHERE {accepted(queries)} GROUP BY n) "
        f"SELECT v.n AS query, coalesce(walks, 0)::BIGINT AS walks, coalesce(pairs, 0)::BIGINT AS pairs FROM (VALUES {names}) v(n) LEFT JOIN w ON w.n = v.n LEFT JOIN p ON p.n = v.n"
    )


def _shared_ctes(queries: dict[str, PathQuery], part: Expr) -> str:
    """c(query, graph_walks, view_reads, isolated_walks) of queries that are the part, or a hop before the part.

    The view is built forward. A query with a constant at its end reads the pairs that end there and prepends the hop;
    without one, it walks the hop and reads the pairs that begin where it ends.
    """
    rows = []
    for name, q in queries.items():
        hop = factors(q.expr)[0].symbol if len(factors(q.expr)) > len(factors(part)) else ""
        rows.append(f"('{name}', '{hop}', {q.end.node if isinstance(q.end, Const) else 'NULL'}::BIGINT)")
    both = queries | {"part": PathQuery(Var("s"), part, Var("t"))}
    return (
        f"{search_ctes(both)}, w AS (SELECT f.n, count(*) AS walks FROM f JOIN d ON d.n = f.n AND d.a = f.q JOIN e ON e.label = d.label AND e.src = f.t GROUP BY f.n), "
        f"v AS MATERIALIZED (SELECT DISTINCT s AS src, t AS dst FROM f WHERE {accepted({'part': both['part']})}), h(query, hop, ends) AS (VALUES {', '.join(rows)}), "
        "bound AS (SELECT h.query, count(DISTINCT v.src) AS reads, count(e.src) AS walks FROM h JOIN v ON v.dst = h.ends LEFT JOIN e ON e.label = h.hop AND e.dst = v.src GROUP BY h.query), "
        "hops AS (SELECT DISTINCT h.query, e.src, e.dst FROM h JOIN e ON e.label = h.hop WHERE h.ends IS NULL), "
        "free AS (SELECT h.query, (SELECT count(*) FROM e WHERE e.label = h.hop) AS walks, "
        "CASE WHEN h.hop = '' THEN (SELECT count(*) FROM v) ELSE (SELECT count(*) FROM hops JOIN v ON v.src = hops.dst WHERE hops.query = h.query) END AS reads FROM h WHERE h.ends IS NULL), "
        "c AS (SELECT h.query, coalesce(b.walks, f.walks, 0) AS graph_walks, coalesce(b.reads, f.reads, 0) AS view_reads, coalesce(w.walks, 0) AS isolated_walks "
        "FROM h LEFT JOIN bound b ON b.query = h.query LEFT JOIN free f ON f.query = h.query LEFT JOIN w ON w.n = h.query "
        "UNION ALL SELECT 'shared', walks, 0, NULL FROM w WHERE n = 'part')"
    )


def cost_table_sql(queries: dict[str, PathQuery], part: Expr) -> str:
    line = "graph_walks::BIGINT AS graph_walks, view_reads::BIGINT AS view_reads, (graph_walks + view_reads)::BIGINT AS shared_walks, isolated_walks::BIGINT AS isolated_walks, (coalesce(isolated_walks, 0) - graph_walks - view_reads)::BIGINT AS difference"
    total = "(SELECT 'total' AS query, sum(graph_walks) AS graph_walks, sum(view_reads) AS view_reads, sum(isolated_walks) AS isolated_walks FROM c)"
    return f"{_shared_ctes(queries, part)} SELECT query, {line} FROM c UNION ALL SELECT query, {line} FROM {total} t"


def shared_walks_sql(queries: dict[str, PathQuery], part: Expr) -> str:
    """(query, walks, pairs): edges walked by the queries that read the part."""
    return (
        f"{_shared_ctes(queries, part)}, p AS (SELECT n, count(DISTINCT (s, t)) AS pairs FROM f WHERE {accepted(queries)} GROUP BY n) "
        "SELECT c.query, c.graph_walks::BIGINT AS walks, coalesce(p.pairs, 0)::BIGINT AS pairs FROM c LEFT JOIN p ON p.n = c.query WHERE c.query <> 'shared'"
    )


def view_reads_sql(queries: dict[str, PathQuery], part: Expr) -> str:
    return f"{_shared_ctes(queries, part)} SELECT query, view_reads::BIGINT AS view_walks FROM c WHERE query <> 'shared'"


def ratios_sql(queries: dict[str, PathQuery], part: Expr) -> str:
    return (
        f"{_shared_ctes(queries, part)}, t AS (SELECT sum(graph_walks + view_reads)::BIGINT AS a, sum(isolated_walks)::BIGINT AS b FROM c) "
        "SELECT a AS shared_walks, b AS isolated_walks, round((b - a)::DOUBLE / a, 6) AS extra_over_shared, round((b - a)::DOUBLE / b, 6) AS saving_over_isolated FROM t"
    )


def backward_walks_sql(queries: dict[str, PathQuery]) -> str:
    """(query, walks, pairs) of searches from the ends: the inverted paths, walked forward."""
    return walks_sql({n: PathQuery(q.end, inverted(q.expr), q.start) for n, q in queries.items()})
