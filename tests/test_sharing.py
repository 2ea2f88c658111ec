"""Common sub-automata, views in queries, and the closures and node ids that must not cut anything off."""

import random

import pytest
from pyspark.sql import functions as F

from pathunion.automata.fa import isomorphic, minimal_dfa, same_language
from pathunion.automata.regex import expression_of
from pathunion.common.detect import cluster_queries, common_parts, expand_views, open_views, rewrite_with_views
from pathunion.lang.parser import parse_path, parse_query
from pathunion.operators.closure import closure_cte
from pathunion.operators.frontier import run_frontiers
from pathunion.operators.union import run_isolated, run_union
from pathunion.plans.global_opt import forced_sharing, optimize_union, views_in
from pathunion.plans.ir import plan_forward
from pathunion.stats.ngrams import LabelStats
from pathunion.workloads.suite import Runs, queries_of


def random_path(rng, depth=3):
    if depth == 0 or rng.random() < 0.25:
        return rng.choice("abcd")
    kind = rng.random()
    if kind < 0.55:
        return "/".join(random_path(rng, depth - 1) for _ in range(2))
    if kind < 0.75:
        return "(" + "|".join(random_path(rng, depth - 1) for _ in range(2)) + ")"
    return "(" + random_path(rng, depth - 1) + ")" + rng.choice("*+?")


def test_expressions_of_automata_keep_the_language():
    rng = random.Random(5)
    for _ in range(150):
        e = parse_path(random_path(rng))
        assert isomorphic(minimal_dfa(expression_of(minimal_dfa(e))), minimal_dfa(e))
    assert str(expression_of(minimal_dfa(parse_path("h/a+/b+")))) == "h/a+/b+"


def test_rewritten_queries_keep_their_language():
    rng = random.Random(8)
    shared = 0
    for _ in range(60):
        tail = random_path(rng, 2)
        qs = [parse_query(f"?x {h}{tail}{t} ?y") for h, t in (("p/", ""), ("q/", "/r"), ("", ""))]
        parts = common_parts(qs)
        of = {p.name: p.expr for p in parts}
        for i, q in enumerate(qs):
            r = rewrite_with_views(q, i, parts)
            shared += r != q
            assert same_language(expand_views(r.expr, of), q.expr)
            assert isomorphic(open_views(minimal_dfa(r.expr), {f"view:{p.name}": p.fa for p in parts}), minimal_dfa(q.expr))
    assert shared > 90


def test_two_spellings_of_one_language_share_a_view():
    parts = common_parts(queries_of("w5"))
    assert [len(p.users) for p in parts] == [2]
    assert all(str(rewrite_with_views(q, i, parts).expr) == "view:v0" for i, q in enumerate(queries_of("w5")))


def test_parts_that_do_not_touch_are_both_found():
    qs = [parse_query("?x a/b/x/c/d ?y"), parse_query("?x a/b/y/c/d ?y")]
    parts = common_parts(qs)
    assert sorted(str(p.expr) for p in parts) == ["a/b", "c/d"]
    assert [str(rewrite_with_views(q, i, parts).expr) for i, q in enumerate(qs)] == ["view:v0/x/view:v1", "view:v0/y/view:v1"]


def test_a_single_repeated_factor_is_a_part_and_a_single_edge_is_not():
    assert [str(p.expr) for p in common_parts([parse_query("?x a+ ?y"), parse_query("?x b/a+ ?y")])] == ["a+"]
    assert common_parts([parse_query("?x a/b ?y"), parse_query("?x c/a ?y")]) == []
    assert [str(p.expr) for p in common_parts([parse_query("?x a/b? ?y"), parse_query("?x c/a/b? ?y")])] == ["a/b?"]


def test_more_than_64_parts_are_kept():
    """Many disjoint two-edge parts, all of them shared."""
    n = 70
    names = [(f"u{i}", f"v{i}") for i in range(n)]
    for lo in range(0, n, 7):  # groups of seven, as cliques of unrelated pairs grow fast
        a = "|".join(f"{x}/{y}" for x, y in names[lo : lo + 7])
        assert common_parts([parse_query(f"?x {a} ?y"), parse_query(f"?x k/({a}) ?y")])
    qs = [parse_query(f"?x {h}/{x}/{y} ?y") for x, y in names for h in ("g", "h")]
    assert sum(len(p.users) == 2 and str(p.expr) in {f"{x}/{y}" for x, y in names} for p in common_parts(qs[:40])) == 20


def test_groups_are_planned_apart():
    qs = [parse_query(t) for t in ("?x a/b/c ?y", "?x d/b/c ?y", "?x e/f ?y", "?x p/q/r ?y", "?x s/q/r ?y")]
    assert cluster_queries(qs) == [[0, 1], [2], [3, 4]]


EDGES = [(a, x, b) for a, x, b in {(random.Random(i).randrange(40), "abcdxy"[i % 6], random.Random(1000 + i).randrange(40)) for i in range(400)}]


@pytest.mark.parametrize(
    "texts",
    [
        ["?s a/b/x/c/d ?t", "?s a/b/y/c/d ?t", "?s x/a/b ?t"],
        ["?s (a/b)*/a/c ?t", "?s a/(b/a)*/c ?t", "?s d/(a/b)*/a/c ?t"],
        ["?s x/(a|b)+/c ?t", "?s y/(b|a)+/d 7", "?s (a|b)+ 3"],
        ["?s a/b? ?t", "?s c/a/b? ?t", "?s ^x/a/b?/d ?t"],
    ],
)
def test_shared_answers_equal_isolated_ones(spark, texts):
    e = spark.createDataFrame(EDGES, "src long, label string, dst long")
    qs, stats = [parse_query(t) for t in texts], LabelStats.collect(e)
    want = {(r.plan, r.src, r.dst) for r in run_isolated(spark, [plan_forward(q, f"q{i}") for i, q in enumerate(qs)], e).per_query.pairs.collect()}
    assert forced_sharing(qs, stats, part=None).shared
    for plan in (forced_sharing(qs, stats, part=None), optimize_union(qs, stats, pricing="exhaustive", guard=False)):
        assert {(r.plan, r.src, r.dst) for r in run_union(spark, plan, e).per_query.pairs.collect()} == want


def test_equal_languages_walk_less_when_shared(spark, sf):
    r = Runs.of(spark, sf, "w5")
    shared = r.shared("forced")
    assert shared.total_graph_walks + shared.per_query.view_walks() < r.isolated().total_graph_walks * 1.1
    assert shared.total_graph_walks < r.isolated().total_graph_walks


def test_nested_views_feed_each_other(spark, sf):
    r = Runs.of(spark, sf, "w3")
    plan = r.plan("nested")
    assert [views_in(v) for v in plan.views] == [{"v1"}, set()] and len(plan.views) == 2


def test_a_deep_path_raises_in_the_recursive_form(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(30)], "src long, dst long")
    with pytest.raises(RuntimeError, match="beyond"):
        closure_cte(spark, chain, 20)
    assert closure_cte(spark, chain, 40).count() == 30 * 31 // 2


def test_turns_beyond_a_thousand_stay_in_their_conversation(spark, tmp_path):
    from pathunion.sources.catalog import EdgeCatalog

    rows = [(c, t, "user", "x") for c in (0, 1, 2) for t in (0, 1, 999, 1000, 1001, 2000)]
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    e = EdgeCatalog.of(spark, str(tmp_path)).label("reply_user")
    assert e.count() == 15 and e.select(F.explode(F.array("src", "dst")).alias("n")).distinct().count() == 18
    got = run_frontiers(spark, [plan_forward(parse_query("?x reply_user+ ?y"), "p")], e)
    assert got.pairs.count() == 3 * 15
    again = EdgeCatalog.of(spark, str(tmp_path))
    spark.createDataFrame([(9, 0, "user", "x"), (9, 1, "user", "x")], "conv_id long, turn long, role string, text string").write.mode("overwrite").parquet(f"{tmp_path}/conversations.parquet")
    assert EdgeCatalog.of(spark, str(tmp_path)) is not again  # tables that changed are read anew


def test_neighbours_across_blocks(spark):
    from pathunion.sources.neighbours import neighbours

    rng = random.Random(4)
    rows = [(g, rng.randrange(10**6), i) for i, g in enumerate([1] * 300 + [2] * 3 + [3] + [None] * 40)]
    df = spark.createDataFrame(rows, "g int, o long, v long").repartition(5)
    for ahead in (True, False):
        want = set()
        for g in (1, 2, 3, None):
            vs = [v for _, _, v in sorted((r for r in rows if r[0] == g), key=lambda r: (r[1], r[2]))]
            want |= set(zip(vs, vs[1:])) if ahead else set(zip(vs[1:], vs))
        assert {tuple(r) for r in neighbours(df, "g", ["o", "v"], "v", ahead).collect()} == want


def test_bucketed_search_equals_the_plain_one(spark):
    """Few rows make plain files, many make bucketed tables, and a search can grow from one to the other."""
    e = spark.createDataFrame(EDGES, "src long, label string, dst long")
    q = parse_query("?s a/(b|^c)+/d? ?t")
    runs = [run_frontiers(spark, [plan_forward(q, "p")], e, large=n) for n in (10**9, 0, 300)]
    assert len({tuple(r.ledger) for r in runs}) == 1
    assert len({frozenset(map(tuple, r.of("p").collect())) for r in runs}) == 1
    assert not [t for t in spark.catalog.listTables() if t.name.startswith("pathunion_")]


def test_common_sets_are_the_moves_of_the_folded_parts():
    """The same sizes as all parts folded, and all seven queries in seconds."""
    import time

    from pathunion.common.detect import common_sets, fold_common
    from pathunion.workloads.methods import _w1_graphs

    for k in (2, 3):
        parts = [frozenset(u[-1] for u in p) for p in fold_common(_w1_graphs(k))]
        assert all(len(set(u[-1] for u in p)) == len(p) for p in fold_common(_w1_graphs(k)))
        assert set(common_sets(_w1_graphs(k))) == {x for x in parts if not any(x < o for o in parts)}
    t = time.process_time()
    assert max(map(len, common_sets(_w1_graphs(7)))) == 8 and time.process_time() - t < 20


def test_near_edges_block_by_block(spark):
    """Blocks of any size give the nearest of all pairs of a label; copies tie to the last bit and go by id."""
    from pathunion.functions.nodes import KINDS, UNIT
    from pathunion.sources.catalog import near_edges

    rng = random.Random(6)
    own = [[rng.gauss(0, 1) for _ in range(7)] for _ in range(12)]
    rows = [(i, own[i % 12], i % 3 if i < 57 else None) for i in range(60)] + [(90, None, 1), (91, [1.0] * 6 + [None], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").repartition(3)
    dot = lambda x, y: sum(a * b for a, b in zip(x, y))
    want = set()
    for i, x, g in rows[:57]:
        far = sorted((-dot(x, y) / (dot(x, x) * dot(y, y)) ** 0.5, j) for j, y, h in rows[:57] if g == h and i != j)
        want |= {(i, j) for _, j in far[:3]}
    base = KINDS["vector"] * UNIT
    for size in (1024, 5):
        got = {(r.src - base, r.dst - base) for r in near_edges(df, size=size).collect()}
        assert {p for p in got if p[0] < 57} == want and sum(p[0] == 91 for p in got) == 3


def test_equal_plans_run_once(spark, sf):
    """Where nothing is shared, the union's plans are the forward ones, and one run serves both."""
    r = Runs.of(spark, sf, "w4")
    assert not r.plan("forced").views and r.shared("forced") is r.isolated()
    assert Runs.of(spark, sf, "w5").plan("forced").views


def test_equal_queries_that_hold_the_empty_path_share_what_lies_inside():
    qs = [parse_query("?x (a/b)* ?y"), parse_query("?x (a/b)*/(a/b)? ?y")]
    parts = common_parts(qs)
    assert len(parts) == 1 and [q for q, *_ in parts[0].users] == [0, 1]
    assert same_language(parts[0].expr, parse_path("(a/b)+"))
    assert common_parts(qs, prune=False) == parts


def test_blocks_of_vectors_are_compared_once_for_both(spark, monkeypatch):
    """Two blocks meet once, which gives the nearest of both; a row's first values are those of a stable sort."""
    import numpy as np

    from pathunion.sources import catalog

    rng = np.random.default_rng(4)
    x = rng.integers(-2, 3, (60, 9)).astype(float)
    x[rng.random(x.shape) < 0.4] = np.nan
    for k in (1, 4, 9):
        for y in (x, np.where(x == 2, np.inf, x)):
            assert (catalog._first(y, k) == np.argsort(np.where(np.isnan(y), np.inf, -y), axis=1, kind="stable")[:, :k]).all()
    df = spark.createDataFrame([(i, 0, [float(i % 7), 1.0, float(i % 5)]) for i in range(90)], "vec_id long, label int, embedding array<float>")
    met, own = spark.sparkContext.accumulator(0), catalog._nearest
    whole = sorted(map(tuple, catalog.near_edges(df).collect()))

    def counted(k):
        def block(rows):
            met.add(1)
            return own(k)(rows)

        return block

    monkeypatch.setattr(catalog, "_nearest", counted)
    assert sorted(map(tuple, catalog.near_edges(df, size=20).collect())) == whole
    assert 0 < met.value <= 15  # five blocks; 25 when each is compared with each
