"""The baselines: automaton-product search, relational algebra with a closure operator, isolated plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.lang.ast import Alt, Cat, Empty, Expr, NotIn, PathQuery, Repeat, Step, labels_of
from pathunion.operators.closure import closure, closure_onto
from pathunion.operators.frontier import FrontierResult, run_frontiers
from pathunion.plans.ir import plan_forward
from pathunion.sources.catalog import EdgeCatalog


def eval_product(spark: SparkSession, q: PathQuery, edges: DataFrame, name: str = "product") -> FrontierResult:
    """Minimal automaton times graph, always from the start side, no views."""
    return run_frontiers(spark, [plan_forward(q, name)], edges)


def eval_closure_algebra(catalog: EdgeCatalog, e: Expr) -> DataFrame:
    """Bottom up: joins for concatenation, unions for alternatives, a closure for each repetition.

    A closure before other factors is applied to their pairs, from the right, and built in full only where it stands last.

    Where the whole expression holds for the empty path, the ends of the edges of its labels are paired with themselves.
    """
    pairs, empty = _algebra(catalog, e)
    if empty:
        ends = catalog.edges(labels_of(e)).select(F.explode(F.array("src", "dst")).alias("src"))
        pairs = pairs.unionByName(ends.select("src", F.col("src").alias("dst")))
    return pairs.distinct()


def _algebra(catalog: EdgeCatalog, e: Expr) -> tuple[DataFrame, bool]:
    """(pairs of paths with an edge at least, whether the empty path matches too)."""
    if isinstance(e, Step):
        d = catalog.label(e.label)
        return (d.select("src", "dst") if not e.inverse else d.select(F.col("dst").alias("src"), F.col("src").alias("dst"))), False
    if isinstance(e, NotIn):
        return catalog.edges([x for x in catalog.alphabet if x not in e.labels]).select("src", "dst").distinct(), False
    if isinstance(e, Empty):
        return catalog.edges([]).select("src", "dst"), True
    if isinstance(e, Alt):
        got = [_algebra(catalog, p) for p in e.parts]
        out = got[0][0]
        for pairs, _ in got[1:]:
            out = out.unionByName(pairs)
        return out.distinct(), any(empty for _, empty in got)
    if isinstance(e, Cat):
        out, empty = _algebra(catalog, e.parts[-1])
        for p in reversed(e.parts[:-1]):
            if isinstance(p, Repeat) and p.mark in "+*" and not empty:
                inner, none = _algebra(catalog, p.part)
                out = closure_onto(inner, out, none or p.mark == "*")
                continue
            left, none = _algebra(catalog, p)
            both = left.join(out.select(F.col("src").alias("mid"), F.col("dst").alias("end")), F.col("dst") == F.col("mid")).select("src", F.col("end").alias("dst"))
            both = both.unionByName(left) if empty else both
            both = both.unionByName(out) if none else both
            out, empty = both.distinct(), empty and none
        return out, empty
    assert isinstance(e, Repeat)
    inner, empty = _algebra(catalog, e.part)
    return (inner if e.mark == "?" else closure(inner)), empty or e.mark in "*?"
