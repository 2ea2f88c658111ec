import random

import pytest
from pyspark.sql import functions as F

from pathunion.lang.parser import parse_path, parse_query
from pathunion.operators.frontier import run_frontiers
from pathunion.plans.cost import Estimator
from pathunion.plans.enumerate import all_costs, best_plan
from pathunion.plans.global_opt import optimize_union
from pathunion.plans.ir import Seed, chain, piece, plan_backward, plan_forward, plan_from, plan_materialized
from pathunion.stats.ngrams import LabelStats
from pathunion.workloads.methods import G0
from pathunion.workloads.suite import Runs


@pytest.fixture(scope="module")
def g0(spark):
    return spark.createDataFrame([(a, x, b) for x, a, b in G0], "src long, label string, dst long").cache()


@pytest.mark.parametrize(("text", "walks", "answers"), [("?x a/c/d ?y", (9, 11, 12), {(1, 31), (2, 31), (3, 32)}), ("?x b/c/d ?y", (6, 10, 11), {(4, 32), (5, 31)})])
def test_worked_example(spark, g0, text, walks, answers):
    q = parse_query(text)
    r = run_frontiers(spark, [plan_forward(q), plan_materialized(q, 1, 3), plan_backward(q), plan_from(q, 1)], g0)
    assert (r.walks("forward"), r.walks("materialized") + r.walks("materialized_view"), r.walks("backward")) == walks
    for name in ("forward", "materialized", "backward", "mid"):
        assert {tuple(x) for x in r.of(name).collect()} == answers


def brute(edges, dfa_text, start=None):
    from pathunion.automata.fa import minimal_dfa

    dfa, out = minimal_dfa(parse_path(dfa_text)), set()
    nodes = {a for _, a, _ in edges} | {b for _, _, b in edges}
    for s in nodes if start is None else [start]:
        seen, todo = {(s, dfa.start)}, [(s, dfa.start)]
        while todo:
            n, q = todo.pop()
            if q in dfa.accept:
                out.add((s, n))
            for y, t in dfa.out[q]:
                for x, a, b in edges:
                    for hop in [(a, b)] if y == x else [(b, a)] if y == "^" + x else []:
                        if hop[0] == n and (hop[1], t) not in seen:
                            seen.add((hop[1], t))
                            todo.append((hop[1], t))
    return out


CYCLE = [("a", 1, 2), ("a", 2, 3), ("a", 3, 1), ("b", 3, 4), ("b", 4, 4), ("c", 2, 5)]


@pytest.mark.parametrize("text", ["a+", "a+/b", "(a/a)*/b+", "^a/c", "a?/c", "(a|^a)+", "a*", "b+/^b", "zzz", "a/zzz"])
def test_cyclic_graphs_settle_and_agree(spark, text):
    e = spark.createDataFrame([(a, x, b) for x, a, b in CYCLE], "src long, label string, dst long")
    q = parse_query(f"?x {text} ?y")
    r = run_frontiers(spark, [plan_forward(q, "f"), plan_backward(q, "b")], e)
    want = brute(CYCLE, text)
    assert {tuple(x) for x in r.of("f").collect()} == want == {tuple(x) for x in r.of("b").collect()}


def test_constants_and_unknown_nodes(spark, g0):
    for text, want in (("1 a/c ?y", {(1, 21)}), ("?x c/d 31", {(11, 31), (12, 31)}), ("?x c/d 999", set())):
        q = parse_query(text)
        r = run_frontiers(spark, [plan_forward(q, "f"), plan_backward(q, "b")], g0)
        assert {tuple(x) for x in r.of("f").collect()} == want == {tuple(x) for x in r.of("b").collect()}


def test_ledger_counts_edges_of_distinct_tuples(spark):
    e = spark.createDataFrame([(a, x, b) for x, a, b in CYCLE], "src long, label string, dst long")
    r = run_frontiers(spark, [plan_forward(parse_query("?x a+ ?y"), "f")], e)
    assert r.walks() == 3 + 3 * 3  # three first edges, then one edge from each of the nine pairs


def test_planner_finds_the_least_estimate(spark, sf):
    for w in ("w1", "w2", "w3"):
        r = Runs.of(spark, sf, w)
        est = Estimator(r.stats)
        for q in r.queries:
            assert best_plan(q, est).estimate.walks <= min(all_costs(q, est)) * 1.0001


def test_guard_and_idempotence(spark, sf):
    for w in ("w1", "w2", "w3", "w4"):
        r = Runs.of(spark, sf, w)
        u = optimize_union(r.queries, r.stats)
        assert u.shared_estimate <= u.isolated_estimate
    twice = optimize_union(Runs.of(spark, sf, "w4").queries * 2, Runs.of(spark, sf, "w4").stats)
    assert twice.shared_estimate <= twice.isolated_estimate


def test_statistics_of_no_edges(spark):
    s = LabelStats.collect(spark.createDataFrame([], "src long, label string, dst long"))
    assert s.count == {} and Estimator(s).size(parse_path("a+/b")).pairs == 0


def test_views_as_edges(spark, g0):
    view = chain("v", Seed("all"), [piece(parse_path("c/d"), "append")])
    plan = chain("p", Seed("all"), [piece(parse_path("a"), "append"), piece(parse_path("view:v"), "append")], children=(view,))
    r = run_frontiers(spark, [plan], g0)
    assert {tuple(x) for x in r.pairs.where(F.col("plan") == "p").select("src", "dst").collect()} == {(1, 31), (2, 31), (3, 32)}
    assert r.view_walks("p") == 3 and r.walks("p") == 3


def random_edges(seed):
    rng = random.Random(seed)
    pick = lambda n: rng.randrange(n)
    return [*{(rng.choice("abc"), pick(30), pick(30)) for _ in range(75)}, *{("d", pick(30), 100 + pick(4)) for _ in range(25)}, *{("t", 100 + pick(4), 100 + pick(4)) for _ in range(6)}]


@pytest.mark.parametrize("text", ["(a/b)*/a/d", "a/(b|^c)+", "(a|b)+/d/t+", "d/t+", "(a|^b)*/c", "c/(a|b)*/d/(t|^t)*", "(a/^a)+", "a+/b+"])
def test_hubs_change_neither_pairs_nor_walks(spark, text):
    """What a hub reaches is held once for all its seeds: the same pairs and walks, by fewer tuples."""
    edges = random_edges(7)
    e = spark.createDataFrame([(a, x, b) for x, a, b in edges], "src long, label string, dst long")
    q = parse_query(f"?x {text} ?y")
    plans = [plan_forward(q, "f"), plan_backward(q, "b"), plan_from(q, 0, "m")]
    plain, hubs = (run_frontiers(spark, plans, e, hubs=n) for n in (10**9, 0))
    want = brute(edges, text)
    n = {p.name: len(want) for p in plans}
    assert plain.counts() == n == hubs.counts()  # before the pairs are built
    for p in ("f", "b", "m"):
        assert plain.walks(p) == hubs.walks(p) > 0
        assert {tuple(x) for x in plain.of(p).collect()} == want == {tuple(x) for x in hubs.of(p).collect()}
        assert hubs.of(p).count() == len(want)
    assert plain.counts() == n == hubs.counts()  # and after
    assert sum(r[5] for r in hubs.ledger) <= sum(r[5] for r in plain.ledger)


def test_closures_before_other_factors_are_not_built_in_full(spark, monkeypatch):
    from pathunion.baselines import evaluate

    class Catalog:
        alphabet = ("a", "b", "c", "d", "t")
        edges = lambda self, labels: e.where(F.col("label").isin(list(labels)))
        label = lambda self, x: self.edges([x])

    edges = random_edges(3)
    e = spark.createDataFrame([(a, x, b) for x, a, b in edges], "src long, label string, dst long")
    whole = []
    monkeypatch.setattr(evaluate, "closure", lambda pairs: whole.append(pairs) or closure(pairs))
    from pathunion.operators.closure import closure

    for text, n in (("(a/b)*/a/d", 0), ("a/(b|^c)+/d", 0), ("a/(b|c)*", 1), ("c+/(a/b)*", 2)):
        whole.clear()
        got = [tuple(x) for x in evaluate.eval_closure_algebra(Catalog(), parse_path(text)).collect()]
        assert len(got) == len(set(got)) and set(got) == brute(edges, text) and len(whole) == n


def test_a_long_repetition_takes_few_rounds(spark):
    """Tasks search a block to its end by themselves: the rounds do not grow with the length of its paths."""
    e = spark.createDataFrame([(i, "a", i + 1) for i in range(30)] + [(3, "b", 70)], "src long, label string, dst long")
    plans = [plan_forward(parse_query("?x a+/b? ?y"), "f")]
    plain, local = (run_frontiers(spark, plans, e, hubs=n) for n in (10**9, 0))
    assert max(r[2] for r in plain.ledger) > 25 and max(r[2] for r in local.ledger) < 8
    assert plain.walks() == local.walks() and set(map(tuple, plain.pairs.collect())) == set(map(tuple, local.pairs.collect()))


@pytest.mark.parametrize(("text", "moves"), [("a/d/t+", 30), ("a/d/t+ 101", 30), ("a/(d/t+|c/d)", 20_000)])
def test_small_tails_are_searched_without_rounds(spark, text, moves, monkeypatch):
    """A tail of few edges is searched seed by seed: the same pairs and walks, and no round of tuples is written.

    With few moves in a tail, d is the layer before it.
    """
    from pathunion.operators import frontier, tails as small

    edges = random_edges(11)
    e = spark.createDataFrame([(a, x, b) for x, a, b in edges] + [(1, "t", 7)], "src long, label string, dst long")  # (1, t, 7) may be a copy
    edges = [*edges, ("t", 1, 7)]
    path, end = text.split()[0], (text.split() + ["?y"])[1]
    q = parse_query(f"?x {path} {end}")
    plans = [plan_forward(q, "f"), plan_backward(q, "b", bound=False)]
    plain = run_frontiers(spark, plans, e, hubs=10**9)
    staged, own = [], frontier.stage
    monkeypatch.setattr(frontier, "stage", lambda df, name: staged.append(name) or own(df, name))
    monkeypatch.setattr(small, "TAIL_MOVES", moves)
    assert run_frontiers(spark, plans[:1], e, hubs=0, in_files=True).walks() == plain.walks("f") and not staged
    tails = run_frontiers(spark, plans, e, hubs=0, in_files=True)
    want = {(s, t) for s, t in brute(edges, path) if end == "?y" or t == int(end)}
    for p in ("f", "b"):
        assert tails.walks(p) == plain.walks(p) > 0
        assert tails.counts().get(p, 0) == len(want) and sorted(map(tuple, tails.of(p).collect())) == sorted(want) == sorted(map(tuple, plain.of(p).collect()))


def test_tails_of_copied_edges_count_them_all(spark):
    """Copies of an edge are walked each; a seed meets a node once. Nodes in many batches stay whole."""
    e = spark.createDataFrame([(i % 500, "a", 1000 + i % 700) for i in range(120_000)] + [(1000 + i, "d", i % 5) for i in range(690)] * 2 + [(i, "t", (i + 1) % 4) for i in range(3)], "src long, label string, dst long")
    plans = [plan_forward(parse_query("?x a/d/t+ ?y"), "f"), plan_backward(parse_query("?x a/d/t+ ?y"), "b")]
    plain, tails = run_frontiers(spark, plans, e, hubs=10**9), run_frontiers(spark, plans, e, in_files=True)
    for p in ("f", "b"):
        assert tails.walks(p) == plain.walks(p) > 120_000
        assert set(map(tuple, tails.of(p).collect())) == set(map(tuple, plain.of(p).collect()))
    assert tails.counts() == plain.counts()


def test_first_edges_are_tuples_without_their_seeds(spark):
    """Where all paths begin anywhere, the first round is the edges themselves; a repetition after it is searched as before."""
    edges = random_edges(5)
    e = spark.createDataFrame([(a, x, b) for x, a, b in edges] * 2, "src long, label string, dst long")
    for text in ("a/b", "(a|b)/c", "a/b+/c", "a/(b/c)*", "(a/b)+"):
        q = parse_query(f"?x {text} ?y")
        r = run_frontiers(spark, [plan_forward(q, "f"), plan_backward(q, "b")], e)
        assert {tuple(x) for x in r.of("f").collect()} == brute(edges, text) == {tuple(x) for x in r.of("b").collect()}
    r = run_frontiers(spark, [plan_forward(parse_query("?x a/b ?y"), "f")], e)
    a = {(s, t) for x, s, t in edges if x == "a"}
    assert r.walks() == 2 * len(a) + 2 * sum(x == "b" and s == t for _, t in a for x, s, _ in edges)
    assert sum(x[5] for x in r.ledger) == len(a)  # no row for a seed


def test_statistics_equal_their_tables_without_a_join_of_edges(spark, monkeypatch):
    from pathunion.stats import ngrams

    e = spark.createDataFrame([(a, x, b) for x, a, b in random_edges(9)] + [(3, "a", 3), (3, "a", 3), (None, "b", 2), (2, "c", None)], "src long, label string, dst long")
    both = e.unionAll(e.selectExpr("dst as src", "concat('^', label) as label", "src as dst"))
    triples = {(r["first"], r["second"], r["third"]): r["paths"] for r in ngrams.trigram_stats(both).collect()}
    pairs = {(r["first"], r["second"]): r["paths"] for r in ngrams.bigram_stats(both).collect()}
    labels = {r["label"]: r for r in ngrams.label_stats(e).collect()}
    large = LabelStats.collect
    monkeypatch.setattr(ngrams, "DEGREES", 0)
    joined = large(e)
    monkeypatch.undo()
    monkeypatch.setattr(ngrams, "trigram_stats", None)
    s = LabelStats.collect(e)
    assert s == joined and s.trigram == triples and s.bigram == pairs
    for x, r in labels.items():
        assert (s.count[x], s.srcs[x], s.dsts[x]) == (r["edges"], r["distinct_src"], r["distinct_dst"]) == (s.count["^" + x], s.dsts["^" + x], s.srcs["^" + x])


def test_previous_buyers_are_read_off_the_next_ones(spark, sf, duck, monkeypatch):
    from pathunion.sources import neighbours
    from pathunion.sources.catalog import EdgeCatalog
    from pathunion.sources.vocabulary import duck_rule

    ordered, own = [], neighbours.stage
    monkeypatch.setattr(neighbours, "stage", lambda df, name: ordered.append(name) or own(df, name))
    got = EdgeCatalog(spark, sf).edges(["prevBuyer", "nextBuyer"])
    assert len(ordered) == 1
    for x in ("prevBuyer", "nextBuyer"):
        assert sorted(map(tuple, got.where(F.col("label") == x).select("src", "dst").collect())) == sorted(duck.execute(duck_rule(x)).fetchall())


@pytest.mark.parametrize("text", ["(a/b)*/a/d", "(a|b)+/d/t+", "c/(a|b)*/d/(t|^t)*/t", "(a/^a)+"])
def test_repetitions_in_arrays_give_the_same_pairs_and_walks(spark, text, monkeypatch):
    """A repetition is counted seed by seed outside of what hubs reach: no round is written, with hubs and without."""
    from pathunion.operators import frontier, reaches

    edges = random_edges(13)
    e = spark.createDataFrame([(a, x, b) for x, a, b in edges] + [(edges[0][1], edges[0][0], edges[0][2])], "src long, label string, dst long")  # one edge twice
    q = parse_query(f"?x {text} ?y")
    plans = [plan_forward(q, "f"), plan_backward(q, "b")]
    plain = run_frontiers(spark, plans, e, hubs=10**9)
    want = brute(edges, text)
    staged, own = [], frontier.stage
    monkeypatch.setattr(frontier, "stage", lambda df, name: staged.append(name) or own(df, name))
    monkeypatch.setattr(frontier, "run_tails", lambda *a: None)
    for most in (reaches.MOST_HUBS, 0):
        monkeypatch.setattr(reaches, "MOST_HUBS", most)
        got = run_frontiers(spark, plans, e, hubs=0, in_files=True)
        assert got.joined or not any(reaches._fits(p, {}) for p in plans)
        for p in ("f", "b"):
            assert got.walks(p) == plain.walks(p) > 0
            assert got.counts().get(p, 0) == len(want) and sorted(map(tuple, got.of(p).collect())) == sorted(want)
        assert not got.joined or not staged or not all(reaches._fits(p, {}) for p in plans)
        assert not got.apart() or not want


def test_pairs_of_plans_that_lie_apart_are_not_compared(spark, monkeypatch):
    from pathunion.operators import frontier
    from pathunion.operators.union import UnionResult

    ring = [(i, "a", (i + 1) % 20) for i in range(20)] + [(100 + i, "b", 100 + (i + 1) % 30) for i in range(30)] + [(500, "c", 501), (501, "d", 502), (502, "d", 503)]
    e = spark.createDataFrame(ring, "src long, label string, dst long")
    monkeypatch.setattr(frontier, "run_tails", lambda *a: None)
    run = lambda *ts: UnionResult(run_frontiers(spark, [plan_forward(parse_query(f"?x {t} ?y"), f"q{i}") for i, t in enumerate(ts)], e, hubs=0, in_files=True), [])
    far = run("a+", "b+", "c/d")
    assert far.per_query.apart() and "Aggregate" not in far.answers._jdf.queryExecution().optimizedPlan().toString()
    assert far.answers.count() == far.answers.distinct().count() == 400 + 900 + 1
    near = run("a+", "a/a+")
    assert not near.per_query.apart() and near.answers.count() == 400
