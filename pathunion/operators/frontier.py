"""Semi-naive frontier search: many plans in one loop, one join and one aggregation a round, exact walk counts.

A tuple (seed, node, q) says that a path from seed to node has brought plan state q. A round joins the tuples found
last with the moves of their state (a few rows, bounded by the plans) and with the edges on (kind, label, key); it
groups what was reached with the number of walks that reached it, marks what is new against the tuples kept so far,
and adds a round to them. Its ledger is one small aggregate of the stored columns, so a task that runs twice counts once.

Above `large` rows, edges lie bucketed by (kind, label, key) and the tuples kept by (seed, node, q): a round exchanges the
frontier to its edges and what it reached to the tuples kept, and neither edges nor kept tuples move; the kept tuples
are read once a round, past a hash table of what was reached, and not sorted. Below it they are plain files, which
adaptive execution broadcasts or reads in few tasks.

Plan states are taken level by level: a level is left when nothing new is found in it, so all tuples that enter the next
one are known when it starts. Then the seeds that meet a hub (`hubs`) are noted with it and searched on outside what it
reaches; a hub's walks count once for each of its seeds. Tuples of states that no move leaves are not built by the search:
their walks are sums of degrees, and the pairs are made, and all files deleted, when somebody asks for pairs.
"""

from __future__ import annotations

import weakref
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.plans.ir import FrontierPlan, Move
from pathunion.sources.staging import Buckets, stage, unstage

from .hubs import LOCAL_MOVES, LOCAL_REACH, graphs_of, hubs_of, levels_of, search_of, steps_of
from .reaches import run_reaches
from .tails import run_tails

LEDGER = "plan string, part string, round int, graph_walks long, view_walks long, new_tuples long"


class FrontierResult:
    """pairs: (plan, src, dst), distinct, and ledger: rows of LEDGER, each made when first asked for."""

    def __init__(self, pairs: DataFrame | Callable[[], DataFrame], ledger: list[tuple] | Callable[[], list[tuple]], counts: Callable[[], dict[str, int]] | None = None):
        self._pairs, self._counts, self._ledger = pairs, counts, ledger
        self.joined = False  # whether pairs are made anew by whoever reads them
        self._spans: Callable[[], dict[str, tuple[int, int] | None]] | None = None

    @property
    def ledger(self) -> list[tuple]:
        if callable(self._ledger):
            self._ledger = self._ledger()
        return self._ledger

    @property
    def pairs(self) -> DataFrame:
        if callable(self._pairs):
            self._pairs = self._pairs()
        return self._pairs

    def stored(self) -> DataFrame:
        """The pairs in files, for who reads them again and again."""
        if self.joined:
            self._pairs, self.joined = stage(self.pairs, "pairs"), False
        return self.pairs

    def apart(self) -> bool:
        """Whether the sources of different plans are known to lie apart, so that no two plans share a pair."""
        spans = sorted(x for x in self._spans().values() if x) if self._spans else []
        return self._spans is not None and all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))

    def counts(self) -> dict[str, int]:
        """Pairs of each plan that has some, without building them where the search can count."""
        if self._counts is None or not (callable(self._pairs) or self.joined):
            return {r["plan"]: r["count"] for r in self.pairs.groupBy("plan").count().collect()}
        return self._counts()

    def walks(self, plan: str | None = None) -> int:
        return sum(r[3] for r in self.ledger if plan in (None, r[0]))

    def view_walks(self, plan: str | None = None) -> int:
        return sum(r[4] for r in self.ledger if plan in (None, r[0]))

    def of_query(self, plan: str, column: int) -> int:
        """Walks (column 3) or view reads (4) of a plan and of the views that are its own."""
        return sum(r[column] for r in self.ledger if r[0] == plan or r[0].startswith(plan + "_"))

    def of(self, plan: str) -> DataFrame:
        return self.pairs.where(F.col("plan") == plan).select("src", "dst")


#: Rows from which edges and kept tuples are bucketed: some hundred MB.
LARGE = 20_000_000
#: Rows of edges and views from which hubs are looked for.
HUBS = 10_000


class _Known:
    """The tuples kept, round by round: plain files, and a bucketed table once there are many."""

    def __init__(self, spark: SparkSession, large: int):
        self.spark, self.large, self.rounds, self.table, self.total = spark, large, [], None, 0

    def add(self, df: DataFrame) -> None:
        k = len(self.rounds)
        if self.table:
            self.table.add(df, k)
            self.rounds.append(self.table.rows(k))
        else:
            self.rounds.append(stage(df, "round"))

    def at(self, k: int) -> DataFrame:
        return self.table.rows(k % len(self.rounds)) if self.table else self.rounds[k]

    def last(self) -> DataFrame:
        return self.at(-1)

    def rows(self) -> DataFrame:
        if self.table:
            return self.table.rows()
        return self.spark.read.schema(self.rounds[0].schema).parquet(*[r.staged_at for r in self.rounds])

    def grown(self, fresh: int) -> None:
        """Moves to the table when the tuples kept have become many."""
        self.total += fresh
        if not self.table and self.total > self.large:
            plain, self.table = self.rounds, Buckets(self.spark, "rounds", ["seed", "node", "q"])
            for k, r in enumerate(plain):
                self.table.add(r.repartition(self.table.buckets, "seed", "node", "q"), k)
                unstage(r)

    def drop(self) -> None:
        if self.table:
            self.table.drop()
        else:
            for r in self.rounds:
                unstage(r)


def _directed(edges: DataFrame, symbols: set[str]) -> DataFrame:
    """(label, src, dst) with a row set of its own for each ^label asked for."""
    e = edges.select("label", "src", "dst")
    back = sorted(s for s in symbols if s.startswith("^"))
    fwd = sorted(symbols - set(back))
    out = e.where(F.col("label").isin(fwd)) if fwd else e.limit(0)
    if back:
        out = out.unionAll(e.where(F.col("label").isin([s[1:] for s in back])).select(F.concat(F.lit("^"), "label").alias("label"), F.col("dst").alias("src"), F.col("src").alias("dst")))
    return out


def _lies_on_a_cycle(p: FrontierPlan, m: Move) -> bool:
    seen, todo = {m.to_q}, [m.to_q]
    while todo:
        q = todo.pop()
        new = {x.to_q for x in p.moves if x.from_q == q} - seen
        seen |= new
        todo += new
    return m.from_q in seen


def _with_tails(spark: SparkSession, plans: list[FrontierPlan], ledger: list[tuple], tails: tuple, run: Callable[[list[FrontierPlan]], FrontierResult]) -> FrontierResult:
    """Plans with small tails beside the others, which are run in rounds."""
    names, frame, sums, counted = tails
    rest = [p for p in plans if p.name not in names]
    other = run(rest) if rest else None
    pairs = lambda: stage(frame() if other is None else frame().unionByName(other.pairs), "pairs")
    return FrontierResult(pairs, lambda: ledger + (other.ledger if other else []) + sums(), lambda: counted() | (other.counts() if other else {}))


def _with_reaches(plans: list[FrontierPlan], ledger: list[tuple], found: tuple, run: Callable[[list[FrontierPlan]], FrontierResult]) -> FrontierResult:
    """Plans searched in arrays beside the others, which are run in rounds."""
    names, frame, sums, counted, spans = found
    rest = [p for p in plans if p.name not in names]
    other = run(rest) if rest else None

    def spread() -> dict[str, tuple[int, int] | None]:
        if other is None:
            return spans
        ends = other.pairs.groupBy("plan").agg(F.min("src").alias("a"), F.max("src").alias("b")).collect()
        return spans | {r["plan"]: (r["a"], r["b"]) for r in ends}

    out = FrontierResult(lambda: frame() if other is None else frame().unionByName(other.pairs), lambda: ledger + (other.ledger if other else []) + sums(), lambda: counted() | (other.counts() if other else {}))
    out.joined, out._spans = True, spread
    return out


def run_frontiers(spark: SparkSession, plans: list[FrontierPlan], edges: DataFrame, nodes: DataFrame | None = None, views: dict[str, DataFrame] | None = None, max_rounds: int = 10_000, large: int = LARGE, hubs: int = HUBS, in_files: bool = False) -> FrontierResult:
    """Runs child views first, then all plans in one loop. views: ready view pairs (src, dst) by name.

    nodes (column node) are the nodes that zero-length paths hold for; without it, the ends of the edges are.
    in_files: edges and views lie in files, so they are read where they are unless a repetition walks many of them, and
    plans with small tails are searched without rounds.
    """
    views, ledger = dict(views or {}), []
    children = {c.name: c for p in plans for c in p.children if c.name not in views}
    if children:
        got = run_frontiers(spark, list(children.values()), edges, nodes, views, max_rounds, large, hubs, in_files)
        ledger += [(r[0], "view", *r[2:]) for r in got.ledger]
        held = got.stored()
        views |= {n: held.where(F.col("plan") == n).select("src", "dst") for n in children}
    symbols = set().union(*(p.symbols() for p in plans))
    table = _directed(edges, {s for s in symbols if not s.startswith("view:")})
    for s in sorted(s for s in symbols if s.lstrip("^").startswith("view:")):
        v = views[s.lstrip("^")[5:]]
        table = table.unionAll(v.select(F.lit(s).alias("label"), *((F.col("src"), F.col("dst")) if s[0] != "^" else (F.col("dst").alias("src"), F.col("src").alias("dst")))))
    count: dict[str, int] | None = None
    if in_files:
        rows = table.groupBy("label").agg(F.count("*").alias("n"), F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("none")).collect()
        count = {r["label"]: r["n"] for r in rows}
        if sum(count.values()) >= hubs and not any(r["none"] for r in rows) and (tails := run_tails(spark, table, count, plans)):
            return _with_tails(spark, plans, ledger, tails, lambda rest: run_frontiers(spark, rest, edges, nodes, views, max_rounds, large, hubs, True))
        if sum(count.values()) >= hubs and not any(r["none"] for r in rows) and (found := run_reaches(spark, table, count, plans)):
            return _with_reaches(plans, ledger, found, lambda rest: run_frontiers(spark, rest, edges, nodes, views, max_rounds, large, hubs, True))
    kinds = {m.kind for p in plans for m in p.moves}
    sides = [table.select(F.lit(k).alias("kind"), "label", F.col(a).alias("key"), F.col(b).alias("other")) for k, a, b in (("append", "src", "dst"), ("prepend", "dst", "src")) if k in kinds]
    if not sides:  # plans that read a view and walk nothing
        sides = [table.select(F.lit("append").alias("kind"), "label", F.col("src").alias("key"), F.col("dst").alias("other"))]
    every = sides[0] if len(sides) == 1 else sides[0].unionAll(sides[1])
    around, again = None, {m.symbol for p in plans for m in p.moves if _lies_on_a_cycle(p, m)}
    if in_files and sum(count.get(x, 0) for x in again) <= large:
        adjacent, size, held_here = every, sum(count.values()), False
    else:
        adjacent, held_here = stage(every, "adjacent"), True
        size = adjacent.count()
    if held_here and size > large:
        plain, around = adjacent, Buckets(spark, "adjacent", ["kind", "label", "key"])
        around.add(plain.repartition(around.buckets, "kind", "label", "key"), 0)
        adjacent = around.rows()
        unstage(plain)
    offset, first = {}, 0
    for p in plans:
        offset[p.name] = first
        first += p.n_states
    level, block = levels_of(plans, offset)
    every_move = [(m.from_q + offset[p.name], m.kind, m.symbol, m.to_q + offset[p.name]) for p in plans for m in p.moves]
    first_states = set(offset.values())
    last = sorted(set(level) - {m[0] for m in every_move} - first_states)  # states that no move leaves
    moves = spark.createDataFrame(every_move or [(-1, "append", "", -1)], "q int, kind string, label string, to_q int")
    inner, outer = moves.where(~F.col("to_q").isin(last)), moves.where(F.col("to_q").isin(last))
    owner = [(p.name, offset[p.name], offset[p.name] + p.n_states) for p in plans]
    which = F.lit(None).cast("string")
    for name, a, b in reversed(owner):
        which = F.when((F.col("q") >= a) & (F.col("q") < b), F.lit(name)).otherwise(which)

    first_moves = {p.name: [m for m in every_move if m[0] == offset[p.name]] for p in plans}
    # the first tuples of these plans are their first edges: their seeds are not written
    direct = {p.name for p in plans if p.seed.kind == "all" and not p.zero_length and first_moves[p.name] and all(m[3] not in last for m in first_moves[p.name]) and not any(m.to_q == 0 for m in p.moves)}
    firsts = [m for n in sorted(direct) for m in first_moves[n]]
    # states that only first edges lead to, and that only last moves leave: entered at once
    entered = {m[3] for m in firsts} - {m[3] for m in every_move if m not in firsts} - {m[0] for m in every_move if m[3] not in last}

    starts: list[DataFrame] = [spark.createDataFrame([], "seed long, node long, q int, view long")] if direct else []
    for p in plans:
        if p.name in direct:
            continue
        q0 = F.lit(offset[p.name])
        if p.seed.kind in ("start_const", "end_const"):
            s = spark.createDataFrame([(c,) for c in p.seed.value], "key long")
            starts.append(s.select(F.col("key").alias("seed"), F.col("key").alias("node"), q0.alias("q"), F.lit(0).cast("long").alias("view")))
        elif p.seed.kind == "view":
            v = views[p.seed.value]
            v = v if p.start_is is None or any(m.kind == "prepend" for m in p.moves) else v.where(F.col("src") == p.start_is)
            v = v if p.end_is is None or any(m.kind == "append" for m in p.moves) else v.where(F.col("dst") == p.end_is)
            starts.append(v.select(F.col("src").alias("seed"), F.col("dst").alias("node"), q0.alias("q"), F.lit(1).cast("long").alias("view")))
        else:
            begin = {(m.kind, m.symbol) for m in p.moves if m.from_q == 0}
            hit = F.lit(False)
            for k, x in sorted(begin):
                hit = hit | ((F.col("kind") == k) & (F.col("label") == x))
            s = adjacent.where(hit).select("key").distinct()
            if p.zero_length:
                every = nodes.select(F.col("node").alias("key")) if nodes is not None else edges.select(F.explode(F.array("src", "dst")).alias("key"))
                s = every.distinct()
            starts.append(s.select(F.col("key").alias("seed"), F.col("key").alias("node"), q0.alias("q"), F.lit(0).cast("long").alias("view")))
    seeds = starts[0]
    for s in starts[1:]:
        seeds = seeds.unionAll(s)
    known = _Known(spark, large if again else float("inf"))  # without a repetition no round looks for what is known
    held = []  # staged tables beside the tuples
    steps, fit = steps_of(adjacent, moves, block) if block and size >= hubs else (None, [])
    found_hubs = hubs_of(steps, fit) if fit else None
    if found_hubs is not None:
        held.append(stage(found_hubs, "hubs"))
        found_hubs = None if held[0].isEmpty() else held[0]
    reach = meet = None
    if found_hubs is not None:
        reach, meet = found_hubs.where("down").select("hub", "q", "mov"), found_hubs.where("not down").select("q", "mov", "hub", "size")
    local, graphs = set(), None  # states whose blocks tasks search to their ends by themselves
    if fit and set(fit) == set(block.values()):
        few = steps.count() <= LOCAL_MOVES and (reach is None or reach.count() <= LOCAL_REACH)
        if few:
            none_reached = pd.DataFrame({"hub": np.zeros(0, np.int64), "q": np.zeros(0, np.int64), "mov": np.zeros(0, np.int64)})
            graphs = spark.sparkContext.broadcast(graphs_of(steps.toArrow().to_pandas(), none_reached if reach is None else reach.toArrow().to_pandas()))
            local = set(block)
    back = sorted({m[0] for m in every_move if m[1] == "prepend" and m[0] in block})  # states where the seed's end moves
    of_block = F.lit(None).cast("int")
    for q, b in block.items():
        of_block = F.when(F.col("q") == q, F.lit(b)).otherwise(of_block)
    moves_seed = F.col("q").isin(back) if back else F.lit(False)
    placed = lambda df: df.withColumn("block", of_block).withColumn("fix", F.when(moves_seed, F.col("node")).otherwise(F.col("seed"))).withColumn("mov", F.when(moves_seed, F.col("seed")).otherwise(F.col("node")))
    noted: list[DataFrame] = []  # (block, fix, hub) of each level

    def outside(df: DataFrame, notes: DataFrame) -> DataFrame:
        """Adds `held`: whether the hub of a tuple's seed reaches it."""
        got = placed(df).join(notes, ["block", "fix"], "left").join(reach.withColumn("held", F.lit(True)), ["hub", "q", "mov"], "left")
        return got.withColumn("held", F.col("held").isNotNull())

    def from_hub(notes: DataFrame, reached: DataFrame) -> DataFrame:
        """Tuples (seed, node, q) of noted seeds; reached has hub, q, mov, and back: whether the seed's end moves."""
        got = notes.join(reached, "hub")
        return got.select(F.when(F.col("back"), F.col("mov")).otherwise(F.col("fix")).alias("seed"), F.when(F.col("back"), F.col("fix")).otherwise(F.col("mov")).alias("node"), "q")

    def beyond(over: DataFrame) -> DataFrame:
        """(hub, q, mov, back) one of these moves beyond what a hub reaches."""
        got = reach.join(F.broadcast(over), "q").join(adjacent.withColumnRenamed("key", "mov"), ["kind", "label", "mov"])
        return got.select("hub", F.col("to_q").alias("q"), F.col("other").alias("mov"), moves_seed.alias("back")).distinct()

    is_view = F.col("label").contains("view:")
    rounds = 0

    def of_moves(states: list[int] | None = None) -> DataFrame:
        """The edges that moves from these states walk, or that moves into the last states do."""
        if around:
            return adjacent
        walked = sorted({(m[1], m[2]) for m in every_move if (m[3] in last if states is None else m[0] in states and m[3] not in last)})
        return adjacent.where(F.lit(False) if not walked else F.col("kind").isin([k for k, _ in walked]) & F.col("label").isin([x for _, x in walked]))

    def tally() -> int:
        nonlocal rounds
        rows = known.last().groupBy(which.alias("plan")).agg(F.sum("graph").alias("g"), F.sum("view").alias("v"), F.count_if("fresh").alias("n")).collect()
        ledger.extend((r.plan, "main", rounds, int(r.g), int(r.v), int(r.n)) for r in sorted(rows, key=lambda r: r.plan))
        fresh = sum(r.n for r in rows)
        known.grown(fresh)
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"the search did not settle in {max_rounds} rounds")
        return fresh

    none = F.lit(0).cast("long")
    for k in range(max(level.values(), default=0) + 1):
        here = [q for q, x in level.items() if x == k and (k == 0 or q not in last) and q not in entered]
        if not here:
            continue
        enter = seeds.select("seed", "node", F.col("q").cast("int").alias("q"), "view") if k == 0 else known.rows().where(F.col("q").isin(here)).select("seed", "node", "q").distinct().withColumn("view", none)
        notes = None
        if reach is not None and any(q in block for q in here):
            met = placed(enter).join(meet, ["q", "mov"]).groupBy("block", "fix").agg(F.max(F.struct("size", "hub"))["hub"].alias("hub"))
            notes = stage(met, "noted")
            held.append(notes)
            walked = reach.join(F.broadcast(moves), "q").join(adjacent.withColumnRenamed("key", "mov"), ["kind", "label", "mov"]).groupBy("hub").agg(F.count_if(~is_view).alias("g"), F.count_if(is_view).alias("v"))
            sums = notes.groupBy(F.col("block").alias("q"), "hub").count().join(walked, "hub").groupBy(which.alias("plan")).agg(F.sum(F.col("count") * F.col("g")).alias("g"), F.sum(F.col("count") * F.col("v")).alias("v")).collect()
            ledger.extend((r.plan, "main", rounds, int(r.g), int(r.v), 0) for r in sorted(sums, key=lambda r: r.plan))
            notes = notes if sums else None
        if notes is not None:
            noted.append(notes)
            enter = outside(enter, notes).where("not held")
        known.add(enter.select("seed", "node", "q", none.alias("graph"), "view", F.lit(True).alias("fresh")))
        fresh, on = tally(), len(known.rounds) - 1
        if k == 0 and firsts:
            step = of_moves([m[0] for m in firsts]).join(F.broadcast(spark.createDataFrame([m[1:] for m in firsts], "kind string, label string, q int")), ["kind", "label"])
            on_end = F.col("kind") == "append"
            step = step.select(F.when(on_end, F.col("key")).otherwise(F.col("other")).alias("seed"), F.when(on_end, F.col("other")).otherwise(F.col("key")).alias("node"), "q", (~is_view).cast("long").alias("graph"), is_view.cast("long").alias("view"), F.col("key").alias("_key"))
            step = step.where("_key is not null").groupBy("seed", "node", "q").agg(F.sum("graph").alias("graph"), F.sum("view").alias("view"))
            known.add(step.withColumn("fresh", F.col("q").isin(sorted(entered))))
            tally()
        if notes is not None and any(m[0] in here and m[0] in block and level[m[3]] > k and m[3] not in last for m in every_move):
            over = inner.where(F.col("q").isin(here) & ~F.col("to_q").isin(here))
            crossed = from_hub(notes, beyond(over))
            known.add(crossed.select("seed", "node", "q", none.alias("graph"), none.alias("view"), F.lit(False).alias("fresh")))
            tally()
        ahead = F.col("kind") == "append"
        alone = bool(local) and all(q in local for q in here)
        if alone and fresh:
            at = placed(known.at(on).where("fresh").select("seed", "node", "q"))
            at = at.withColumn("hub", F.lit(-1).cast("long")) if notes is None else at.join(notes.select("block", "fix", "hub"), ["block", "fix"], "left").fillna(-1, ["hub"])
            groups = 16 * int(spark.conf.get("spark.sql.shuffle.partitions"))
            got = at.groupBy("block", F.pmod(F.xxhash64("fix"), F.lit(groups)).alias("group")).applyInPandas(search_of(graphs), "fix long, mov long, q int, graph long, view long, fresh boolean")
            known.add(got.select(F.when(moves_seed, F.col("mov")).otherwise(F.col("fix")).alias("seed"), F.when(moves_seed, F.col("fix")).otherwise(F.col("mov")).alias("node"), "q", "graph", "view", "fresh"))
            tally()
            over = inner.where(F.col("q").isin(here) & ~F.col("to_q").isin(here))
            if any(m[0] in here and m[3] not in here and m[3] not in last for m in every_move):
                step = known.rows().where("fresh").where(F.col("q").isin(here)).select("seed", "node", "q").join(F.broadcast(over), "q").withColumn("key", F.when(ahead, F.col("node")).otherwise(F.col("seed"))).join(adjacent, ["kind", "label", "key"])
                step = step.select(F.when(ahead, F.col("seed")).otherwise(F.col("other")).alias("seed"), F.when(ahead, F.col("other")).otherwise(F.col("node")).alias("node"), F.col("to_q").alias("q"), (~is_view).cast("long").alias("graph"), is_view.cast("long").alias("view"))
                known.add(step.groupBy("seed", "node", "q").agg(F.sum("graph").alias("graph"), F.sum("view").alias("view")).withColumn("fresh", F.lit(False)))
                tally()
        while not alone and fresh and any(m[0] in here and m[3] not in last for m in every_move):
            delta = known.at(on).where("fresh").select("seed", "node", "q")
            step = delta.join(F.broadcast(inner), "q").withColumn("key", F.when(ahead, F.col("node")).otherwise(F.col("seed")))
            step = step.join(of_moves(here), ["kind", "label", "key"])
            step = step.select(
                F.when(ahead, F.col("seed")).otherwise(F.col("other")).alias("seed"), F.when(ahead, F.col("other")).otherwise(F.col("node")).alias("node"),
                F.col("to_q").alias("q"), (~is_view).cast("long").alias("graph"), is_view.cast("long").alias("view"),
            )
            got = step.groupBy("seed", "node", "q").agg(F.sum("graph").alias("graph"), F.sum("view").alias("view"))
            new = F.col("q").isin(here)
            if any(m[0] in here and m[3] in here for m in every_move):
                seen = known.rows().where("fresh").where(new).select("seed", "node", "q", F.lit(True).alias("old"))
                got = (got.hint("shuffle_hash") if known.table else got).join(seen, ["seed", "node", "q"], "left")
                new = new & F.col("old").isNull()
            if notes is not None:
                got = outside(got, notes)
                new = new & ~F.col("held")
            known.add(got.select("seed", "node", "q", "graph", "view", new.alias("fresh")))
            fresh, on = tally(), len(known.rounds) - 1

    tuples = lambda: known.rows().where("fresh").select("seed", "node", "q")
    if last:
        ahead = F.col("kind") == "append"
        at = tuples().join(F.broadcast(outer), "q").withColumn("key", F.when(ahead, F.col("node")).otherwise(F.col("seed")))
        rows = at.join(of_moves().groupBy("kind", "label", "key").count(), ["kind", "label", "key"]).groupBy(which.alias("plan")).agg(F.sum(F.when(~is_view, F.col("count")).otherwise(0)).alias("g"), F.sum(F.when(is_view, F.col("count")).otherwise(0)).alias("v")).collect()
        ledger.extend((r.plan, "main", rounds, int(r.g), int(r.v), 0) for r in sorted(rows, key=lambda r: r.plan))

    states = {p.name: [q + offset[p.name] for q in sorted(p.accept) if q or p.zero_length or p.seed.kind != "all" or any(m.to_q == 0 for m in p.moves)] for p in plans}
    keep = F.lit(False)
    for p in plans:
        ok = F.col("q").isin(states[p.name]) if states[p.name] else F.lit(False)
        if p.start_is is not None:
            ok = ok & (F.col("seed") == p.start_is)
        if p.end_is is not None:
            ok = ok & (F.col("node") == p.end_is)
        keep = keep | ok
    accepted = [q for x in states.values() for q in x]
    single = all(len(x) < 2 for x in states.values())  # then no pair is found by two states
    free = all(p.start_is is None and p.end_is is None for p in plans)
    named = lambda df: df.where(keep).select(which.alias("plan"), F.col("seed").alias("src"), F.col("node").alias("dst"))
    whole = reach.where(F.col("q").isin(accepted)).withColumn("back", moves_seed) if reach is not None else None

    def searched() -> DataFrame:
        """Pairs of the tuples that were searched one by one, and of moves into the last states."""
        out, ends = named(tuples()), None
        if [q for q in last if q in accepted]:
            ahead = F.col("kind") == "append"
            at = tuples().join(F.broadcast(outer), "q").withColumn("key", F.when(ahead, F.col("node")).otherwise(F.col("seed"))).join(of_moves(), ["kind", "label", "key"])
            ends = at.select(F.when(ahead, F.col("seed")).otherwise(F.col("other")).alias("seed"), F.when(ahead, F.col("other")).otherwise(F.col("node")).alias("node"), F.col("to_q").alias("q"))
            for n in noted:
                ends = ends.unionByName(from_hub(n, beyond(outer)))
            out = out.unionAll(named(ends).distinct())
        return out

    def frame() -> DataFrame:
        out = searched()
        for n in noted:
            out = out.unionAll(named(from_hub(n, whole)))
        return out if single else out.distinct()

    def counts() -> dict[str, int]:
        if not (single and free):
            return {r["plan"]: r["count"] for r in frame().groupBy("plan").count().collect()}
        out = {r["plan"]: r["count"] for r in searched().groupBy("plan").count().collect()}
        for n in noted:  # each seed of a hub has all that the hub reaches
            each = n.groupBy(F.col("block").alias("q"), "hub").agg(F.count("*").alias("n")).join(whole.groupBy("hub").agg(F.count("*").alias("r")), "hub")
            for r in each.groupBy(which.alias("plan")).agg(F.sum(F.col("n") * F.col("r")).alias("c")).collect():
                out[r["plan"]] = out.get(r["plan"], 0) + r["c"]
        return out

    def drop() -> None:
        known.drop()
        if held_here:
            around.drop() if around else unstage(adjacent)
        if graphs is not None:
            graphs.destroy()
        for h in held:
            unstage(h)

    def pairs() -> DataFrame:
        out = stage(frame(), "pairs")
        clear()
        return out

    result = FrontierResult(pairs, ledger, counts)
    clear = weakref.finalize(result, drop)  # files of a result that nobody asks go with it
    clear.atexit = False
    return result


def ledger_frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, LEDGER)
