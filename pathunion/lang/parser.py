"""Property-path surface syntax: names, `/`, `|`, `*`, `+`, `?`, `^`, `!`, parentheses; and queries around it."""

from __future__ import annotations

import re
from collections.abc import Callable

from .ast import Alt, Cat, Const, Empty, Expr, NotIn, PathQuery, PathUnion, Repeat, Step, Var, inverted

_TOKEN = re.compile(r"\s*(?:([A-Za-z_][\w:.-]*)|([/|*+?^!()]))")


def _tokens(text: str) -> list[str]:
    out, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"can't read {text[at:]!r} at {at}")
        out.append(m[1] or m[2])
        at = m.end()
    return out


def parse_path(text: str) -> Expr:
    toks, at = _tokens(text), 0

    def peek() -> str:
        return toks[at] if at < len(toks) else ""

    def take(want: str = "") -> str:
        nonlocal at
        t = peek()
        if not t or want and t != want:
            raise ValueError(f"expected {want or 'more'} at token {at} of {text!r}")
        at += 1
        return t

    def alt() -> Expr:
        parts = [cat_()]
        while peek() == "|":
            take()
            parts.append(cat_())
        return parts[0] if len(parts) == 1 else Alt(tuple(parts))

    def cat_() -> Expr:
        parts = [post()]
        while peek() == "/":
            take()
            parts.append(post())
        return parts[0] if len(parts) == 1 else Cat(tuple(parts))

    def post() -> Expr:
        if peek() == "^":
            take()
            return inverted(post())
        e = atom()
        while peek() in ("*", "+", "?"):
            e = Repeat(e, take())
        return e

    def atom() -> Expr:
        if peek() == "(":
            take()
            if peek() == ")":
                take()
                return Empty()
            e = alt()
            take(")")
            return e
        if peek() == "!":
            take()
            names = []
            if peek() == "(":
                take()
                names.append(take())
                while peek() == "|":
                    take()
                    names.append(take())
                take(")")
            else:
                names.append(take())
            return NotIn(tuple(sorted(names)))
        t = take()
        if not re.match(r"[A-Za-z_]", t):
            raise ValueError(f"unexpected {t!r} in {text!r}")
        return Step(t)

    e = alt()
    if at < len(toks):
        raise ValueError(f"unexpected {peek()!r} in {text!r}")
    return e


def parse_query(text: str, resolver: Callable[[str], int | None] | None = None) -> PathQuery:
    """`?x path ?y`, where either end may be a constant: a number, or a name that resolver turns into a node."""
    m = re.match(r"\s*(\S+)\s+(.+?)\s+(\S+)\s*$", text)
    if not m:
        raise ValueError(f"not a path query: {text!r}")

    def term(t: str) -> Var | Const:
        if t.startswith("?"):
            return Var(t[1:])
        if t.isdigit():
            return Const(int(t))
        node = resolver(t) if resolver else None
        return Const(-1 if node is None else node)  # an unknown name is a node without edges

    return PathQuery(term(m[1]), parse_path(m[2]), term(m[3]))


def parse_union(texts: list[str], resolver: Callable[[str], int | None] | None = None) -> PathUnion:
    return PathUnion(tuple(parse_query(t, resolver) for t in texts))
