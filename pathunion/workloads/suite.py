"""The workloads: unions of path queries on the edge vocabulary, run isolated, shared and optimised."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.functions.nodes import node
from pathunion.lang.ast import PathQuery, labels_of
from pathunion.lang.parser import parse_path, parse_query
from pathunion.measures.costs import cost_rows, cost_table, ratios
from pathunion.measures.oracle import answers_sql, backward_walks_sql, cost_table_sql, counts_sql, ratios_sql, shared_walks_sql, view_reads_sql, walks_sql
from pathunion.operators.union import UnionResult, run_isolated, run_union
from pathunion.plans.global_opt import UnionPlan, forced_sharing, optimize_union, seeded_views, views_in
from pathunion.plans.ir import FrontierPlan, plan_backward, plan_forward
from pathunion.sources.catalog import EdgeCatalog
from pathunion.stats.ngrams import LabelStats

#: Fixed values of the seven-query workload: hops and the nations that end them.
HOPS = ("coUrgent", "nextBuyer", "richer", "", "poorer", "prevBuyer", "segLeader")
NATIONS = (3, 7, 11, 13, 17, 19, 23)
TAIL = "livesIn/locatedIn+/dealsWith+"


def _w1(end: Callable[[int], str]) -> list[str]:
    return [f"?p {h + '/' if h else ''}{TAIL} {end(n)}" for h, n in zip(HOPS, NATIONS, strict=True)]


TEXTS: dict[str, list[str]] = {
    "w0": ["?x placed/contains/ofBrand ?y", "?x ^shippedBy/contains/ofBrand ?y"],
    "w1": _w1(lambda n: str(node("nation", n))),
    "w2": _w1(lambda n: "?y"),
    "w3": ["?x nextBuyer/richer/livesIn/locatedIn+ ?y", "?x coUrgent/richer/livesIn/locatedIn+ ?y", "?x segLeader/livesIn/locatedIn+ ?y"],
    "w4": ["?x placed/contains ?y", "?x basedIn/dealsWith ?y"],
    "w5": ["?x (coUrgent/richer)*/coUrgent/livesIn ?y", "?x coUrgent/(richer/coUrgent)*/livesIn ?y"],
    "w6": [f"?x placed/contains/ofBrand {node('brand', 7)}", f"?x coUrgent/placed/contains/ofBrand {node('brand', 7)}"],
    "w7": ["?u did_signup/(then_view|then_click)*/then_purchase ?e"],
    "w8": ["?x (reply_user/reply_assistant)+ ?y"],
    "w9": ["?x (linksTo/^linksTo)+ ?y", "?x (sameText|^sameText)+/judged_good ?y", "?x near+ ?y"],
}


#: The part that a workload's queries share, where each query is that part with one hop before it at most.
SHARED = {"w1": TAIL, "w2": TAIL, "w5": "(coUrgent/richer)*/coUrgent/livesIn", "w6": "placed/contains/ofBrand"}


def queries_of(w: str) -> list[PathQuery]:
    return [parse_query(t) for t in TEXTS[w]]


def named(w: str) -> dict[str, PathQuery]:
    return {f"q{i}": q for i, q in enumerate(queries_of(w))}


class Runs:
    """Runs of one workload in one folder, each once a session while the folder's tables stay as they are."""

    def __init__(self, spark: SparkSession, sf_dir: str, w: str):
        self.spark, self.w, self.queries = spark, w, queries_of(w)
        self.catalog = EdgeCatalog.of(spark, sf_dir)
        self.edges = self.catalog.edges(set().union(*(labels_of(q.expr) for q in self.queries)))
        self._held: dict[str, object] = {}

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str, w: str) -> Runs:
        held = spark.sparkContext.__dict__.setdefault("_pathunion_runs", {})
        got = held.get((sf_dir, w))
        if got is None or got.catalog is not EdgeCatalog.of(spark, sf_dir):
            got = held[sf_dir, w] = cls(spark, sf_dir, w)
        return got

    @staticmethod
    def forget(spark: SparkSession) -> None:
        """The next query plans and runs anew; edges and their statistics stay."""
        spark.sparkContext.__dict__.setdefault("_pathunion_runs", {}).clear()

    def once(self, name: str, make: Callable[[], object]):
        if name not in self._held:
            self._held[name] = make()
        return self._held[name]

    @property
    def stats(self) -> LabelStats:
        return self.catalog.stats(set().union(*(labels_of(q.expr) for q in self.queries)))

    def isolated(self, space: str = "forward") -> UnionResult:
        """Forward plans only, backward plans from the constants, or each query's best plan by estimate."""
        if space in ("forward", "backward"):
            make = plan_forward if space == "forward" else plan_backward
            return self._alone([make(q, f"q{i}") for i, q in enumerate(self.queries)])
        alone = lambda: optimize_union(self.queries, self.stats, min_users=len(self.queries) + 1)
        return self.once("isolated full", lambda: self._alone(list(alone().residuals.values())))

    def _alone(self, plans: list[FrontierPlan]) -> UnionResult:
        """Plans that read no common view: the same plans, however they were chosen, run once."""
        key = repr([replace(p, note="", estimate=None) for p in plans])
        return self.once(key, lambda: run_isolated(self.spark, plans, self.edges))

    def plan(self, kind: str) -> UnionPlan:
        if kind == "forced":
            return self.once("plan forced", lambda: forced_sharing(self.queries, self.stats))
        if kind == "nested":
            return self.once("plan nested", lambda: forced_sharing(self.queries, self.stats, part=None))
        if kind == "seeded":
            return self.once("plan seeded", lambda: seeded_views(forced_sharing(self.queries, self.stats)))
        return self.once(f"plan {kind}", lambda: optimize_union(self.queries, self.stats, pricing=kind))

    def shared(self, kind: str = "settled", batch: bool = True) -> UnionResult:
        plan = self.plan(kind)
        if batch and not plan.views:
            return self._alone(list(plan.residuals.values()))
        return self.once(f"shared {kind} {batch}", lambda: run_union(self.spark, plan, self.edges, batch))

    def nested(self) -> UnionResult:
        """All common parts forced, the larger ones built from the smaller ones."""
        return self.once("nested", lambda: run_union(self.spark, self.plan("nested"), self.edges))

    def names(self) -> list[str]:
        return [f"q{i}" for i in range(len(self.queries))]


def _count_frame(r: Runs, got: UnionResult, walks: bool) -> DataFrame:
    """Per query the pairs, and the walks; every query has a row."""
    counts = got.per_query.counts()
    rows = [(n, got.per_query.walks(n), counts.get(n, 0)) for n in r.names()]
    df = r.spark.createDataFrame(rows, "query string, walks long, pairs long")
    return df if walks else df.drop("walks")


def workload_queries() -> tuple[dict, dict]:
    qs: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
    sql: dict[str, str] = {}
    for w in TEXTS:
        qs[f"{w}_answers"] = lambda s, d, w=w: Runs.of(s, d, w).shared().answers
        sql[f"{w}_answers"] = answers_sql(named(w))
        qs[f"{w}_isolated"] = lambda s, d, w=w: _count_frame(Runs.of(s, d, w), Runs.of(s, d, w).isolated(), True)
        sql[f"{w}_isolated"] = walks_sql(named(w))
        part = SHARED.get(w)
        qs[f"{w}_shared"] = lambda s, d, w=w, part=part: _count_frame(Runs.of(s, d, w), Runs.of(s, d, w).shared("forced"), part is not None)
        sql[f"{w}_shared"] = shared_walks_sql(named(w), parse_path(part)) if part else counts_sql(named(w))
        qs[f"{w}_cost_table"] = lambda s, d, w=w: cost_table(s, cost_rows(Runs.of(s, d, w).isolated(), Runs.of(s, d, w).shared("forced"), Runs.of(s, d, w).names()))
        if part:
            sql[f"{w}_cost_table"] = cost_table_sql(named(w), parse_path(part))
    for i in range(7):
        qs[f"w1_q{i + 1}"] = lambda s, d, i=i: Runs.of(s, d, "w1").shared("forced").per_query.of(f"q{i}")
        sql[f"w1_q{i + 1}"] = answers_sql({f"q{i}": queries_of("w1")[i]})
    both = lambda s, d, a, b: cost_rows(Runs.of(s, d, "w1").isolated(a), Runs.of(s, d, "w1").shared(b), Runs.of(s, d, "w1").names())
    qs["w1_ratios"] = lambda s, d: ratios(s, both(s, d, "forward", "forced"))
    qs["w1_ratios_full"] = lambda s, d: ratios(s, both(s, d, "full", "settled"))
    qs["w1_cost_table_full"] = lambda s, d: cost_table(s, both(s, d, "full", "settled"))
    qs["w1_backward"] = lambda s, d: _count_frame(Runs.of(s, d, "w1"), Runs.of(s, d, "w1").isolated("backward"), True)
    sql["w1_backward"] = backward_walks_sql(named("w1"))
    sql["w1_ratios"] = ratios_sql(named("w1"), parse_path(TAIL))
    sql["view_walks"] = view_reads_sql(named("w1"), parse_path(TAIL))
    qs["w1_seeded"] = lambda s, d: Runs.of(s, d, "w1").shared("seeded").answers
    qs["w1_batched"] = lambda s, d: Runs.of(s, d, "w1").shared("forced", True).answers
    qs["w1_unbatched"] = lambda s, d: Runs.of(s, d, "w1").shared("forced", False).answers
    for k in ("w1_seeded", "w1_batched", "w1_unbatched"):
        sql[k] = answers_sql(named("w1"))
    qs["view_walks"] = lambda s, d: s.createDataFrame([(n, Runs.of(s, d, "w1").shared("forced").per_query.view_walks(n)) for n in Runs.of(s, d, "w1").names()], "query string, view_walks long")
    qs["w2_cost_table_full"] = lambda s, d: cost_table(s, cost_rows(Runs.of(s, d, "w2").isolated("full"), Runs.of(s, d, "w2").shared(), Runs.of(s, d, "w2").names()))
    qs["w3_nested"] = lambda s, d: s.createDataFrame([(p.name, str(p.expr), ",".join(f"q{q}" for q, *_ in p.users)) for p in Runs.of(s, d, "w3").plan("settled").parts], "part string, expression string, users string")
    sql["w3_nested"] = "SELECT * FROM (VALUES ('v0', 'richer/livesIn/locatedIn+', 'q0,q1'), ('v1', 'livesIn/locatedIn+', 'q0,q1,q2')) v(part, expression, users)"
    qs["w3_nested_answers"] = lambda s, d: Runs.of(s, d, "w3").nested().answers
    sql["w3_nested_answers"] = answers_sql(named("w3"))
    qs["w3_nested_cost_table"] = lambda s, d: cost_table(s, cost_rows(Runs.of(s, d, "w3").isolated(), Runs.of(s, d, "w3").nested(), Runs.of(s, d, "w3").names()))
    qs["w3_nested_views"] = lambda s, d: s.createDataFrame([(p.name, ",".join(sorted(views_in(p)))) for u in [Runs.of(s, d, "w3").plan("nested")] for p in [*u.views, *u.residuals.values()]], "plan string, reads string")
    sql["w3_nested_views"] = "SELECT * FROM (VALUES ('v0', 'v1'), ('v1', ''), ('q0', 'v0'), ('q1', 'v0'), ('q2', 'v1')) v(plan, reads)"
    qs["guard_fallback"] = lambda s, d: s.createDataFrame([(w, Runs.of(s, d, w).plan("settled").shared) for w in ("w1", "w4")], "workload string, shared boolean")
    sql["guard_fallback"] = "SELECT * FROM (VALUES ('w1', false), ('w4', false)) v(workload, shared)"

    def pricing(s: SparkSession, d: str) -> DataFrame:
        rows = []
        for w in ("w2", "w3"):
            for kind in ("amortized", "settled", "exhaustive"):
                p = Runs.of(s, d, w).plan(kind)
                rows.append((w, kind, p.shared, round(p.isolated_estimate, 3), round(p.shared_estimate, 3), [f"{k}:{v}" for k, v in sorted(p.adopted.items())]))
        return s.createDataFrame(rows, "workload string, pricing string, shared boolean, isolated_estimate double, shared_estimate double, adopted array<string>")

    qs["pricing_ablation"] = pricing
    qs["optimality_gap"] = lambda s, d: pricing(s, d).where("pricing != 'amortized'").groupBy("workload").agg(F.round(F.max("shared_estimate") / F.min("shared_estimate"), 6).alias("greedy_over_best"))
    return qs, sql


