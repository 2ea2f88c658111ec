import itertools
import random
import re

import pytest

from pathunion.automata.fa import concat_dfa, isomorphic, minimal_dfa, minimize, position_nfa, same_language, unroll_self_loops
from pathunion.common.detect import (
    Product, common_factors, common_parts, expand_views, fold_common, grown_cliques, is_connected, line_graph, max_cliques, product_graph, rewrite_with_views,
)
from pathunion.lang.ast import Alt, Cat, Repeat, Step
from pathunion.lang.normalize import normalize
from pathunion.lang.parser import parse_path, parse_query


def random_expr(rng, depth=3):
    if depth == 0 or rng.random() < 0.3:
        return Step(rng.choice("abc"))
    k = rng.random()
    if k < 0.4:
        return Cat((random_expr(rng, depth - 1), random_expr(rng, depth - 1)))
    if k < 0.7:
        return Alt((random_expr(rng, depth - 1), random_expr(rng, depth - 1)))
    return Repeat(random_expr(rng, depth - 1), rng.choice("*+?"))


def as_re(e):
    if isinstance(e, Step):
        return e.label
    if isinstance(e, Cat):
        return "".join(f"(?:{as_re(p)})" for p in e.parts)
    if isinstance(e, Alt):
        return "|".join(f"(?:{as_re(p)})" for p in e.parts)
    return f"(?:{as_re(e.part)}){e.mark}"


def test_words_agree_with_regular_expressions():
    rng = random.Random(5)
    words = [w for n in range(5) for w in itertools.product("abc", repeat=n)]
    for _ in range(60):
        e = random_expr(rng)
        dfa, pattern = minimal_dfa(e), re.compile(as_re(e))
        loopfree, back = unroll_self_loops(dfa)
        assert all(a != b for a, _, b in loopfree.moves) and set(back.values()) == set(dfa.moves)
        for w in words:
            want = pattern.fullmatch("".join(w)) is not None
            assert dfa.accepts(w) == want == position_nfa(e).accepts(w) == loopfree.accepts(w)
        assert minimize(dfa) == dfa
        assert same_language(e, normalize(e))


def test_two_spellings_have_one_automaton():
    a, b = parse_path("(x/y)*/x/z"), parse_path("x/(y/x)*/z")
    assert same_language(a, b)
    dfa = minimal_dfa(a)
    assert (dfa.n, len(dfa.moves)) == (3, 3)
    assert not same_language(parse_path("a*"), parse_path("a+"))
    assert isomorphic(concat_dfa(minimal_dfa(parse_path("a+")), minimal_dfa(parse_path("b"))), minimal_dfa(parse_path("a+/b")))


@pytest.mark.parametrize("bad", ["a/", "|a", "(a", "a)", "a//b", "*"])
def test_bad_paths_are_refused(bad):
    with pytest.raises(ValueError):
        parse_path(bad)


def pair(a, b):
    f = [unroll_self_loops(minimal_dfa(parse_path(t)))[0] for t in (a, b)]
    return product_graph([(m,) for m in f[0].moves], line_graph(f[0].moves), f[1].moves, line_graph(f[1].moves))


def test_product_of_two_hop_queries():
    p = pair("h/livesIn/locatedIn+/dealsWith+", "k/livesIn/locatedIn+/dealsWith+")
    cliques = max_cliques(p)
    assert (len(p.nodes), len(p.edges), len(cliques)) == (26, 112, 26)
    connected = [c for c in cliques if is_connected(p, c)]
    assert len(connected) == 9 and sorted(map(len, connected))[-2:][1] == 8
    assert max_cliques(p, pivot=True) == cliques
    assert max(map(len, grown_cliques(p))) == 8
    small = pair("a/c/d", "b/c/d")
    assert (len(small.nodes), len(small.edges), len(max_cliques(small))) == (2, 1, 1)
    assert max_cliques(Product([], {})) == []


def test_direction_contacts_tell_triangle_from_star():
    def labelled(moves):
        return sorted(tuple(sorted(c)) for c in line_graph(moves).values())

    triangle = ((0, "a", 1), (1, "a", 2), (2, "a", 0))
    star = ((0, "a", 1), (0, "a", 2), (0, "a", 3))
    assert labelled(triangle) != labelled(star)
    assert line_graph(((0, "a", 1), (0, "b", 1)))[(0, "a", 1), (0, "b", 1)] == {"ss", "dd"}


def test_common_parts_and_rewriting():
    texts = [f"?p {h}livesIn/locatedIn+/dealsWith+ ?y" for h in ("a/", "b/", "", "c/")]
    qs = [parse_query(t) for t in texts]
    parts = common_parts(qs)
    assert [str(p.expr) for p in parts] == ["livesIn/locatedIn+/dealsWith+"] and len(parts[0].users) == 4
    assert {"/".join(map(str, r)) for r, u in common_factors(qs).items() if len(u) == 4} >= {"livesIn/locatedIn+/dealsWith+"}
    for i, q in enumerate(qs):
        back = expand_views(rewrite_with_views(q, i, parts).expr, {p.name: p.expr for p in parts})
        assert same_language(back, q.expr)
    assert common_parts([parse_query("?x a/b ?y"), parse_query("?x c/d ?y")]) == []
    assert max(map(len, fold_common([unroll_self_loops(minimal_dfa(q.expr))[0] for q in qs]))) == 8
