"""Running a union plan: views once, all residuals in one loop, then the set union."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.plans.global_opt import UnionPlan, views_in
from pathunion.plans.ir import FrontierPlan
from pathunion.sources.staging import stage

from .frontier import FrontierResult, run_frontiers


@dataclass
class UnionResult:
    per_query: FrontierResult
    view_ledger: list[tuple]

    @cached_property
    def answers(self) -> DataFrame:
        pairs = self.per_query.pairs.select("src", "dst")
        return pairs if self.per_query.apart() else pairs.distinct()

    @property
    def view_walks(self) -> int:
        return sum(r[3] + r[4] for r in self.view_ledger)

    @property
    def total_graph_walks(self) -> int:
        return sum(r[3] for r in self.view_ledger) + self.per_query.walks()


def union_answers(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out.distinct()


def run_isolated(spark: SparkSession, plans: list[FrontierPlan], edges: DataFrame, batch: bool = True) -> UnionResult:
    """Each query by its own plan: in one loop, or with batch=False one loop after the other."""
    if batch:
        got = run_frontiers(spark, plans, edges, in_files=True)
    else:
        each = [run_frontiers(spark, [p], edges, in_files=True) for p in plans]
        got = FrontierResult(lambda: reduce(DataFrame.unionByName, (e.pairs for e in each)), [r for e in each for r in e.ledger])
    return UnionResult(got, [])


def run_union(spark: SparkSession, plan: UnionPlan, edges: DataFrame, batch: bool = True) -> UnionResult:
    views, ledger, todo = {}, [], list(plan.views)
    while todo:  # views that read no view yet to be built, together
        ready = [v for v in todo if not views_in(v) & {x.name for x in todo}]
        got = run_frontiers(spark, ready, edges, views=views, in_files=True)
        ledger += got.ledger
        held = got.stored()
        views |= {v.name: held.where(F.col("plan") == v.name).select("src", "dst") for v in ready}
        todo = [v for v in todo if v not in ready]
    plans = list(plan.residuals.values())
    if batch:
        done = run_frontiers(spark, plans, edges, views=views, in_files=True)
    else:
        each = [run_frontiers(spark, [p], edges, views=views, in_files=True) for p in plans]
        done = FrontierResult(lambda: reduce(DataFrame.unionByName, (e.pairs for e in each)), [r for e in each for r in e.ledger])
    return UnionResult(done, ledger)
