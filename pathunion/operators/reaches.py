"""Plans with a repetition over a graph that fits in arrays: what each seed reaches is counted in the tasks, without rounds.

A plan's states times nodes, joined by its moves, are a graph; a seed reaches what can be reached from its node in the first
state. What a hub reaches is held once: a seed that reaches the hub is searched outside of it only, and what the hub
reaches, its walks and its pairs, count once for each of its seeds. The search is exact whatever hubs are chosen. Pairs are
a join of seeds with what their hubs reach, beside the pairs found outside; they are not written before somebody does.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.plans.ir import FrontierPlan
from pathunion.sources.staging import stage

from .hubs import LOCAL_REACH, MARKS, _walk, levels_of

#: Edges that the plans' moves walk, up to which they are held as arrays (on the driver and by each task).
REACH_MOVES = 8_000_000
#: Hubs of a plan at most.
MOST_HUBS = 4_096
#: Rows of what hubs reach up to which every task holds them for the pairs; Spark joins more as it chooses.
SMALL_REACH = 4_000_000
SUMS = "plan int, graph long, view long, fresh long, pairs long"


def _fits(p: FrontierPlan, count: dict[str, int]) -> bool:
    """Whether a seed's answers are what its node reaches: any start, one kind of moves, a repetition, one last state."""
    free = p.seed.kind == "all" and not p.zero_length and p.start_is is None and p.end_is is None
    one = len({m.kind for m in p.moves}) == 1 and len(p.accept) == 1 and 0 not in p.accept
    return free and one and bool(levels_of([p], {p.name: 0})[1]) and sum(count.get(m.symbol, 0) for m in p.moves) <= REACH_MOVES


def _spread(ptr: np.ndarray, adj: np.ndarray, now: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What moves lead to from these vertices, and how many from each."""
    cnt = ptr[now + 1] - ptr[now]
    return adj[np.repeat(ptr[now] - np.cumsum(cnt) + cnt, cnt) + np.arange(cnt.sum())], cnt


class Reach:
    """A plan's graph as arrays, its hubs, and the seeds."""

    def __init__(self, p: FrontierPlan, ends: dict[str, tuple[np.ndarray, np.ndarray]]):
        ahead = p.moves[0].kind == "append"
        none = np.zeros(0, np.int64)
        sides = [ends.get(m.symbol, (none, none))[:: 1 if ahead else -1] for m in p.moves]
        nodes = np.unique(np.concatenate([x for s in sides for x in s]))
        wide = p.n_states
        a = np.concatenate([np.searchsorted(nodes, s[0]) * wide + m.from_q for m, s in zip(p.moves, sides, strict=True)])
        b = np.concatenate([np.searchsorted(nodes, s[1]) * wide + m.to_q for m, s in zip(p.moves, sides, strict=True)])
        view = np.concatenate([np.full(len(s[0]), "view:" in m.symbol) for m, s in zip(p.moves, sides, strict=True)])
        met = np.zeros(len(nodes) * wide, bool)
        met[a] = met[b] = True
        codes = np.flatnonzero(met)
        number = np.cumsum(met, dtype=np.int64) - 1
        a, b, n = number[a], number[b], len(codes)
        self.node, state = nodes[codes // wide], codes % wide
        every = np.bincount(a, minlength=n)
        self.reads = np.bincount(a, weights=view, minlength=n).astype(np.int64)
        self.walks = every - self.reads
        self.ptr = np.concatenate([[0], np.cumsum(every)])
        self.adj = b[np.argsort(a, kind="stable")].astype(np.int32)
        back_ptr = np.concatenate([[0], np.cumsum(np.bincount(b, minlength=n))])
        self.good = state == next(iter(p.accept))
        self.seeds = np.flatnonzero((state == 0) & (every > 0))
        self.hubs, self.hub_of = self._hubs(back_ptr, a[np.argsort(b, kind="stable")].astype(np.int32))

    def _hubs(self, back_ptr: np.ndarray, back: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
        """What each hub reaches, and the hub that each vertex reaches, -1 for none."""
        n, m = len(self.good), len(self.adj)
        hub_of, mark, free = np.full(n, -1, np.int32), np.full(n, -1), np.ones(n, bool)
        score = np.diff(back_ptr) * np.diff(self.ptr)
        mixed = (np.arange(n, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20)
        order = np.lexsort((mixed, -score))
        hubs, left, poor, held = [], 20 * (n + m) + 10**6, 0, 0
        for stamp, v in enumerate(order[score[order] > 0].tolist()):
            if left <= 0 or poor > 2_000 or len(hubs) == MOST_HUBS:
                break
            if not free[v]:
                continue
            r = _walk(self.ptr, self.adj, v, mark, 2 * stamp)
            left, poor = left - len(r), poor + 1
            if len(r) < 16 or held + len(r) > LOCAL_REACH:
                continue
            up = _walk(back_ptr, back, v, mark, 2 * stamp + 1, free)
            left -= len(up)
            if len(up) < 4:
                continue
            free[up], poor, held = False, 0, held + len(r)
            hub_of[up] = len(hubs)
            hubs.append(r.astype(np.int32))
        return hubs, hub_of

    def outside(self, seeds: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(seed, vertex) of what seeds reach outside of their hubs, each once, themselves included; in pieces."""
        inside, at = np.zeros(len(self.good), bool), np.zeros(len(self.good), np.int64)
        hub = self.hub_of[seeds]
        for h in np.unique(hub).tolist():
            own = seeds[hub == h]
            if h >= 0:
                inside[self.hubs[h]] = True
            start = own[~inside[own]]
            yield from self._search(start, inside, at)
            if h >= 0:
                inside[self.hubs[h]] = False

    def _search(self, start: np.ndarray, inside: np.ndarray, at: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        if not len(start):
            return
        seen, now, parts = inside.copy(), np.unique(start), []  # what all of them reach together
        while now.size:
            seen[now] = True
            parts.append(now)
            new = _spread(self.ptr, self.adj, now)[0]
            now = np.unique(new[~seen[new]])
        here = np.sort(np.concatenate(parts))
        n = len(here)
        at[here] = np.arange(n)
        to, cnt = _spread(self.ptr, self.adj, here)
        kept = ~inside[to]
        ptr = np.concatenate([[0], np.cumsum(np.bincount(np.repeat(np.arange(n), cnt)[kept], minlength=n))])
        adj = at[to[kept]]
        some = min(len(start), max(1, MARKS // n))
        mark = np.zeros(some * n, bool)
        for lo in range(0, len(start), some):
            now, met = np.arange(len(start[lo : lo + some])) * n + at[start[lo : lo + some]], []
            while now.size:
                mark[now] = True
                met.append(now)
                v = now % n
                yield start[lo + now // n], here[v]
                new, cnt = _spread(ptr, adj, v)
                new += np.repeat(now - v, cnt)
                now = np.unique(new[~mark[new]])
            for x in met:
                mark[x] = False


def search_reaches(held, names: list[str], back: list[bool], pairs: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of numbers of seeds, all plans' one after the other: the sums of SUMS outside of hubs, or the pairs (plan, src, dst)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = np.concatenate([b.column(0).to_numpy() for b in batches] or [np.zeros(0, np.int64)])
        first = 0
        for p, name in enumerate(names):
            of = held.value[name]
            seeds = of.seeds[ids[(ids >= first) & (ids < first + len(of.seeds))] - first]
            first += len(of.seeds)
            g = v = fresh = n_pairs = 0
            for seed, vertex in of.outside(seeds):
                hit = of.good[vertex]
                if pairs:
                    a, b = of.node[seed[hit]], of.node[vertex[hit]]
                    for lo in range(0, len(a), 1_000_000):
                        s, d = a[lo : lo + 1_000_000], b[lo : lo + 1_000_000]
                        s, d = (d, s) if back[p] else (s, d)
                        yield pa.RecordBatch.from_pydict({"plan": pa.array(np.full(len(s), p), pa.int32()), "src": pa.array(s, pa.int64()), "dst": pa.array(d, pa.int64())})
                    continue
                g, v, fresh, n_pairs = g + int(of.walks[vertex].sum()), v + int(of.reads[vertex].sum()), fresh + len(vertex), n_pairs + int(hit.sum())
            if not pairs and len(seeds):
                yield pa.RecordBatch.from_pydict({"plan": pa.array([p], pa.int32())} | {k: pa.array([x], pa.int64()) for k, x in (("graph", g), ("view", v), ("fresh", fresh), ("pairs", n_pairs))})

    return run


def run_reaches(spark: SparkSession, table: DataFrame, count: dict[str, int], plans: list[FrontierPlan]) -> tuple[list[str], Callable, Callable, Callable, dict] | None:
    """(plans searched here, pairs, ledger, counts, spans), the middle three made when called; None if no plan fits.

    table has label, src, dst, without nulls; count the edges of each label. A span holds all sources of a plan's pairs.
    """
    fit, held = [], set()
    for p in plans:
        if _fits(p, count) and sum(count.get(x, 0) for x in held | p.symbols()) <= REACH_MOVES:
            fit.append(p)
            held |= p.symbols()
    if not fit:
        return None
    symbols = sorted(held)
    got = table.where(F.col("label").isin(symbols)).select(F.array_position(F.array(*map(F.lit, symbols)), F.col("label")).cast("int").alias("x"), "src", "dst").toArrow()
    x, src, dst = (got.column(c).to_numpy() for c in ("x", "src", "dst"))
    ends = {s: (src[on], dst[on]) for i, s in enumerate(symbols) for on in [np.flatnonzero(x == i + 1)]}
    same: dict[tuple, Reach] = {}  # the graphs of plans that are spelled alike are one in memory; each plan is searched by itself
    of = {}
    for p in fit:
        key = (p.moves, p.n_states, p.accept)
        same[key] = of[p.name] = same.get(key) or Reach(p, ends)
    names, back = [p.name for p in fit], [p.moves[0].kind == "prepend" for p in fit]
    sent = spark.sparkContext.broadcast(of)
    parts = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    total = sum(len(of[n].seeds) for n in names)
    at = spark.range(0, total, 1, parts).repartition(parts)  # neighbours in number to different tasks
    once: dict[str, list] = {}

    def of_hubs(n: str) -> tuple[np.ndarray, list[int]]:
        """How many seeds each hub has, and how many pairs one of them has of it."""
        r = of[n]
        h = r.hub_of[r.seeds]
        return np.bincount(h[h >= 0], minlength=len(r.hubs)), [int(r.good[v].sum()) for v in r.hubs]

    def sums() -> dict:
        if "sums" not in once:
            found = at.mapInArrow(search_reaches(sent, names, back, False), SUMS).groupBy("plan").agg(*(F.sum(c).alias(c) for c in ("graph", "view", "fresh", "pairs"))).collect()
            once["sums"] = sorted(found)
        return once["sums"]

    def ledger() -> list[tuple]:
        rows = []
        for n in names:
            times = of_hubs(n)[0].tolist()
            rows.append((n, "main", 0, *(sum(t * int(w[v].sum()) for t, v in zip(times, of[n].hubs, strict=True)) for w in (of[n].walks, of[n].reads)), 0))
        return rows + [(names[r["plan"]], "main", 1, r["graph"], r["view"], r["fresh"]) for r in sums()]

    def counts() -> dict[str, int]:
        out = {names[r["plan"]]: r["pairs"] for r in sums()}
        for n in names:
            times, each = of_hubs(n)
            out[n] = out.get(n, 0) + sum(t * e for t, e in zip(times.tolist(), each, strict=True))
        return {n: c for n, c in out.items() if c}

    def frame() -> DataFrame:
        """(plan, src, dst), each once; the join with what hubs reach is made by whoever reads it."""
        name_of = F.element_at(F.array(*map(F.lit, names)), F.col("plan") + 1)
        out = stage(at.mapInArrow(search_reaches(sent, names, back, True), "plan int, src long, dst long"), "outside")
        fixes, movs = [], []
        for i, n in enumerate(names):
            r = of[n]
            h = r.hub_of[r.seeds]
            fixes.append(pd.DataFrame({"plan": np.int32(i), "hub": i * MOST_HUBS + h[h >= 0].astype(np.int64), "fix": r.node[r.seeds[h >= 0]]}))
            for k, v in enumerate(r.hubs):
                movs.append(pd.DataFrame({"hub": i * MOST_HUBS + k, "mov": r.node[v[r.good[v]]]}))
        if movs:
            seeds = stage(spark.createDataFrame(pa.Table.from_pandas(pd.concat(fixes), preserve_index=False)).repartition(parts), "fixed")
            reach = stage(spark.createDataFrame(pa.Table.from_pandas(pd.concat(movs).astype(np.int64), preserve_index=False)), "reached")
            turned = F.element_at(F.array(*map(F.lit, back)), F.col("plan") + 1)
            whole = seeds.join(F.broadcast(reach) if sum(map(len, movs)) <= SMALL_REACH else reach, "hub").select("plan", F.when(turned, F.col("mov")).otherwise(F.col("fix")).alias("src"), F.when(turned, F.col("fix")).otherwise(F.col("mov")).alias("dst"))
            out = out.unionAll(whole)
        return out.select(name_of.alias("plan"), "src", "dst")

    spans = {}
    for n, b in zip(names, back, strict=True):
        x = of[n].node[of[n].good] if b else of[n].node[of[n].seeds]
        spans[n] = (int(x.min()), int(x.max())) if len(x) else None
    return names, frame, ledger, counts, spans
