"""Queries against DuckDB on the smallest tables."""

import pytest

import __spark_entry__ as entry

HEAVY = {"w1_unbatched"}
NAMES = sorted(k for k in entry.oracle_sql() if k not in HEAVY and not k.startswith(("op", "pipeline")))
CHOSEN = [k for k in NAMES if k.startswith(("agg_", "fn_", "join_", "win_", "stats_", "step_", "dfa", "closure_", "rpq_"))] + [
    "w1_answers", "w1_isolated", "w1_shared", "w3_answers", "w3_nested", "guard_fallback", "baseline_algebra", "baseline_product", "zero_length_path", "word_match",
    "udaf_dfa_reduce", "udtf_path_edges", "map_local_frontier", "cliques_plain", "prune_ablation", "cluster_queries", "crpq_basic", "answer_diff", "st_tumbling", "st_rpq",
]


def rows(cols, got):
    at = [cols.index(c) for c in sorted(cols)]
    return sorted(repr(tuple(round(r[i], 6) if isinstance(r[i], float) else r[i] for i in at)) for r in got)


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, duck, sf, name):
    df = entry.queries()[name](spark, sf)
    cur = duck.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    assert sorted(df.columns) == sorted(cols)
    assert rows(df.columns, [tuple(r) for r in df.collect()]) == rows(cols, cur.fetchall())


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 751


def test_w9_is_the_surveyed_workload(spark, sf):
    """The closures hold pairs that no single step gives, and near is one of the labels."""
    from pathunion.workloads.suite import Runs

    r = Runs.of(spark, sf, "w9")
    pairs = lambda label: {(e.src, e.dst) for e in r.catalog.label(label).collect()}
    links, near, got = pairs("linksTo"), pairs("near"), {(a.src, a.dst) for a in entry.queries()["w9_answers"](spark, sf).collect()}

    def closed(step):
        to = {}
        for a, b in step:
            to.setdefault(a, set()).add(b)
        out = set()
        for a in to:
            todo, seen = list(to[a]), set(to[a])
            while todo:
                new = to.get(todo.pop(), set()) - seen
                seen |= new
                todo += new
            out |= {(a, b) for b in seen}
        return out

    cited = {}
    for a, b in links:
        cited.setdefault(b, []).append(a)
    step = {(a, b) for x in cited.values() for a in x for b in x}
    assert closed(near) <= got and closed(step) <= got and closed(near) > near


@pytest.mark.parametrize("name", ["w9_answers", "w9_isolated", "w9_shared"])
def test_w9_equals_sql(spark, duck, sf, name):
    test_query_equals_sql(spark, duck, sf, name)


#: Queries over the paths of users in `events`.
JOURNEYS = [
    "cliques_connected",
    "cliques_plain",
    "cluster_queries",
    "common_factors",
    "common_parts",
    "detection_counters",
    "dfa_concat",
    "dfa_equivalence",
    "dfa_table",
    "dfa_minimal",
    "expr_normalize",
]
SEEN = ["signup", "signup,view,click", "view,signup", "signup,click,view", "signup,view,purchase,error", "view", "click,view,click,signup", "", "signup,view,click"]


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """A folder with the events of a few users, out of order and with kinds that are null."""
    d = str(tmp_path_factory.mktemp("events"))
    rows = [(100 * u + 9 - k, f"2024-01-0{k + 1}", u if u != 5 else None, x) for u, w in enumerate(SEEN) for k, x in enumerate([*filter(None, w.split(",")), None])]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").selectExpr("event_id", "cast(ts as timestamp_ntz) as ts", "user_id", "event_type", "1D as value", "'' as props")
    df.repartition(3).write.parquet(f"{d}/events.parquet")
    return d


@pytest.mark.parametrize("name", JOURNEYS)
def test_query_follows_its_table(spark, events, name):
    import duckdb

    df = entry.queries()[name](spark, events)
    got = [tuple(r) for r in df.collect()]
    if name == "detection_counters":  # no SQL: two paths of which one begins the other share its moves, and so does the part found
        want = {r[:2]: r[2:5] for r in got}
        assert want["signup/view/click", "signup/view/purchase/error"] == (6, 3, 3) and len(got) == 4
        return
    duck = duckdb.connect()
    duck.execute(f"create view events as select * from '{events}/events.parquet/*.parquet'")
    cur = duck.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    assert got and sorted(df.columns) == sorted(cols)
    assert rows(df.columns, got) == rows(cols, cur.fetchall())
    where = "users" if "users" in cols else cols[0]
    assert name in ("common_parts", "cliques_plain", "cliques_connected", "cluster_queries", "common_factors") or {2} < {r[df.columns.index(where)] for r in got}


def test_detection_is_counted_with_and_without_pruning(spark, events):
    got = {(r["left_path"], r["right_path"]): r.asDict() for r in entry.queries()["detection_counters"](spark, events).collect()}
    r = got["signup/view/click", "signup/view/purchase/error"]  # three comparisons: the paths, and each with the part they share
    assert (r["cliques"], r["line_nodes"], r["all_cliques"], r["all_line_nodes"]) == (3, 12, 3, 18)
    assert (r["all_product_nodes"], r["all_product_edges"], r["all_connected_cliques"], r["all_calls"]) == (6, 3, 3, r["calls"])
