"""Path expressions as an immutable tree."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True, order=True)
class Expr:
    pass


@dataclass(frozen=True, order=True)
class Empty(Expr):
    """The zero-length path."""

    def __str__(self) -> str:
        return "()"


@dataclass(frozen=True, order=True)
class Step(Expr):
    """One edge; `^label` walks it against its direction."""

    label: str
    inverse: bool = False

    @property
    def symbol(self) -> str:
        return "^" + self.label if self.inverse else self.label

    def __str__(self) -> str:
        return self.symbol


@dataclass(frozen=True, order=True)
class NotIn(Expr):
    """Any one edge whose label is not among these."""

    labels: tuple[str, ...]

    def __str__(self) -> str:
        return "!(" + "|".join(self.labels) + ")"


@dataclass(frozen=True, order=True)
class Cat(Expr):
    parts: tuple[Expr, ...]

    def __str__(self) -> str:
        return "/".join(f"({p})" if isinstance(p, Alt) else str(p) for p in self.parts)


@dataclass(frozen=True, order=True)
class Alt(Expr):
    parts: tuple[Expr, ...]

    def __str__(self) -> str:
        return "|".join(map(str, self.parts))


@dataclass(frozen=True, order=True)
class Repeat(Expr):
    """`*`, `+` or `?` after an expression."""

    part: Expr
    mark: str

    def __str__(self) -> str:
        return f"({self.part}){self.mark}" if isinstance(self.part, (Cat, Alt, Repeat)) else f"{self.part}{self.mark}"


@dataclass(frozen=True)
class Var:
    name: str

    def __str__(self) -> str:
        return "?" + self.name


@dataclass(frozen=True)
class Const:
    node: int

    def __str__(self) -> str:
        return str(self.node)


@dataclass(frozen=True)
class PathQuery:
    start: Var | Const
    expr: Expr
    end: Var | Const

    def __str__(self) -> str:
        return f"{self.start} {self.expr} {self.end}"


@dataclass(frozen=True)
class PathUnion:
    queries: tuple[PathQuery, ...]


def labels_of(e: Expr) -> set[str]:
    if isinstance(e, Step):
        return {e.label}
    if isinstance(e, NotIn):
        return set(e.labels)
    if isinstance(e, (Cat, Alt)):
        return set().union(*map(labels_of, e.parts))
    return labels_of(e.part) if isinstance(e, Repeat) else set()


def reverse(e: Expr) -> Expr:
    """The same paths read from their end."""
    if isinstance(e, Cat):
        return Cat(tuple(reverse(p) for p in reversed(e.parts)))
    if isinstance(e, Alt):
        return Alt(tuple(map(reverse, e.parts)))
    if isinstance(e, Repeat):
        return Repeat(reverse(e.part), e.mark)
    return e


def inverted(e: Expr) -> Expr:
    """`^e` for a compound expression: reversed, each step against its direction."""
    if isinstance(e, Step):
        return Step(e.label, not e.inverse)
    if isinstance(e, Cat):
        return Cat(tuple(inverted(p) for p in reversed(e.parts)))
    if isinstance(e, Alt):
        return Alt(tuple(map(inverted, e.parts)))
    if isinstance(e, Repeat):
        return Repeat(inverted(e.part), e.mark)
    if isinstance(e, NotIn):
        raise ValueError("a negated set can't be inverted")
    return e


def factors(e: Expr) -> tuple[Expr, ...]:
    """The parts of a concatenation; anything else is one factor."""
    return e.parts if isinstance(e, Cat) else (e,)


def cat(parts: tuple[Expr, ...]) -> Expr:
    return parts[0] if len(parts) == 1 else Cat(tuple(parts)) if parts else Empty()
