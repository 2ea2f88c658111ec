"""Expressions of automata: states are taken out one by one, cheapest first, and their paths joined."""

from __future__ import annotations

from pathunion.lang.ast import Alt, Cat, Empty, Expr, Repeat, Step
from pathunion.lang.normalize import normalize

from .fa import Fa


def _step(symbol: str) -> Expr:
    return Step(symbol[1:], True) if symbol.startswith("^") else Step(symbol)


def _then(*parts: Expr) -> Expr:
    some = tuple(p for p in parts if not isinstance(p, Empty))
    return some[0] if len(some) == 1 else Cat(some) if some else Empty()


def _either(a: Expr | None, b: Expr) -> Expr:
    return b if a is None or a == b else Alt((a, b))


def expression_of(fa: Fa) -> Expr | None:
    """A normalised expression of the automaton's language; None where it accepts nothing."""
    start, end = -1, fa.n
    arcs: dict[tuple[int, int], Expr] = {(start, fa.start): Empty()} | {(q, end): Empty() for q in fa.accept}
    for a, x, b in fa.moves:
        arcs[a, b] = _either(arcs.get((a, b)), _step(x))
    left = set(range(fa.n))
    while left:
        into = lambda q: [a for a, b in arcs if b == q and a != q]
        out = lambda q: [b for a, b in arcs if a == q and b != q]
        q = min(left, key=lambda s: (len(into(s)) * len(out(s)), -s))
        loop = arcs.get((q, q))
        around = Repeat(loop, "*") if loop is not None else Empty()
        for a in into(q):
            for b in out(q):
                arcs[a, b] = _either(arcs.get((a, b)), _then(arcs[a, q], around, arcs[q, b]))
        arcs = {k: v for k, v in arcs.items() if q not in k}
        left.remove(q)
    got = arcs.get((start, end))
    return None if got is None else normalize(got)
