"""Algebraic normal form: flat, without repeated alternatives or nested repetitions."""

from __future__ import annotations

from .ast import Alt, Cat, Empty, Expr, Repeat

_JOIN = {("*", "*"): "*", ("+", "+"): "+", ("?", "?"): "?"}


def normalize(e: Expr) -> Expr:
    if isinstance(e, Repeat):
        p = normalize(e.part)
        if isinstance(p, Empty):
            return p
        if isinstance(p, Repeat):
            return Repeat(p.part, _JOIN.get((p.mark, e.mark), "*"))
        return Repeat(p, e.mark)
    if isinstance(e, Alt):
        flat: list[Expr] = []
        for p in map(normalize, e.parts):
            flat += p.parts if isinstance(p, Alt) else (p,)
        flat = sorted(set(flat), key=str)
        if any(isinstance(p, Empty) for p in flat):
            rest = [p for p in flat if not isinstance(p, Empty)]
            return normalize(Repeat(Alt(tuple(rest)) if len(rest) > 1 else rest[0], "?")) if rest else Empty()
        return flat[0] if len(flat) == 1 else Alt(tuple(flat))
    if isinstance(e, Cat):
        out: list[Expr] = []
        for p in map(normalize, e.parts):
            out += p.parts if isinstance(p, Cat) else () if isinstance(p, Empty) else (p,)
        done: list[Expr] = []
        for p in out:
            last = done[-1] if done else None
            if last is not None and isinstance(p, Repeat) and p.mark == "*" and last == p.part:
                done[-1] = Repeat(p.part, "+")
            elif last is not None and isinstance(last, Repeat) and last.mark == "*" and last.part == p:
                done[-1] = Repeat(p, "+")
            elif last is not None and last == p and isinstance(p, Repeat) and p.mark == "*":
                continue
            else:
                done.append(p)
        return done[0] if len(done) == 1 else Cat(tuple(done)) if done else Empty()
    return e
