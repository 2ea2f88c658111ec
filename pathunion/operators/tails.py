"""Plans that end in a small graph: their tails are searched seed by seed in the tasks, by bits, without a tuple in a file.

A plan's tail is a set of states that no move leaves and whose moves walk few edges in all. What each of its vertices (a
node in a state) reaches is worked out once, as a row of bits. One layer of states before it may walk up to LOCAL_MOVES
edges. A seed's first edges lead to that layer or into the tail; what the seed reaches is the union of a few rows, and its
walks are the degrees of what it reached. A plan of another form, or with a larger tail, is searched in rounds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.plans.ir import FrontierPlan

from .hubs import LOCAL_MOVES, levels_of

#: Edges that a tail's moves walk, and its vertices, up to which it is held as bits (8 MB at most).
TAIL_MOVES, TAIL_VERTICES = 20_000, 8_192
SUMS = "plan int, graph long, view long, fresh long, pairs long"


@dataclass(frozen=True)
class Tail:
    plan: FrontierPlan
    kind: str
    core: tuple[int, ...]  # states of the tail
    layer: tuple[int, ...]  # states that lead into it


def tail_of(p: FrontierPlan, count: dict[str, int]) -> Tail | None:
    """How a plan ends in a small graph, given the edges of each symbol; None for a plan of another form."""
    kinds = {m.kind for m in p.moves}
    if p.seed.kind != "all" or p.zero_length or len(kinds) != 1 or any(m.to_q == 0 for m in p.moves):
        return None
    level, left, core = levels_of([p], {p.name: 0})[0], TAIL_MOVES, set()
    for k in sorted(set(level.values()) - {0}, reverse=True):
        here = {q for q, x in level.items() if x == k}
        left -= sum(count.get(m.symbol, 0) for m in p.moves if m.from_q in here)
        if left < 0:
            break
        core |= here
    layer = set(range(1, p.n_states)) - core
    walked = sum(count.get(m.symbol, 0) for m in p.moves if m.from_q in layer)
    ok = core and all(m.to_q in core for m in p.moves if m.from_q in layer) and walked <= LOCAL_MOVES and not layer & p.accept and 0 not in {q for q, x in level.items() if x and q in core}
    return Tail(p, next(iter(kinds)), tuple(sorted(core)), tuple(sorted(layer))) if ok else None


def reached(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """What each of n vertices reaches by edges a to b, itself included: a row of packed bits each."""
    to: list[list[int]] = [[] for _ in range(n)]
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        to[x].append(y)
    rows = np.zeros((n, (n + 7) // 8), np.uint8)
    number, low, open_, done, clock = [-1] * n, [0] * n, [], [False] * n, 0
    for root in range(n):
        if number[root] >= 0:
            continue
        number[root] = low[root] = clock
        clock += 1
        open_.append(root)
        path = [(root, iter(to[root]))]
        while path:
            v, rest = path[-1]
            for w in rest:
                if number[w] < 0:
                    number[w] = low[w] = clock
                    clock += 1
                    open_.append(w)
                    path.append((w, iter(to[w])))
                    break
                if not done[w]:
                    low[v] = min(low[v], number[w])
            else:
                path.pop()
                if path:
                    low[path[-1][0]] = min(low[path[-1][0]], low[v])
                if low[v] == number[v]:  # a component whose successors are all known
                    part = open_[open_.index(v, max(0, len(open_) - (clock - number[v]))) :]
                    del open_[-len(part) :]
                    row = np.zeros(rows.shape[1], np.uint8)
                    for x in part:
                        done[x] = True
                        row[x >> 3] |= 128 >> (x & 7)
                    for x in part:
                        for y in to[x]:
                            row |= rows[y]
                    rows[part] = row
    return rows


def _ends(kind: str) -> tuple[str, str]:
    return ("src", "dst") if kind == "append" else ("dst", "src")


def graphs_of_tails(table: DataFrame, tails: list[Tail]) -> dict[str, tuple]:
    """Each tail as arrays; a tail of too many vertices is left out. table has label, src, dst."""
    moves = lambda t, states: [m for m in t.plan.moves if m.from_q in states]
    walked = sorted({m.symbol for t in tails for m in moves(t, {*t.core, *t.layer})})
    got = table.where(F.col("label").isin(walked)).toArrow() if walked else None
    held: dict[str, dict[str, np.ndarray]] = {}
    if got is not None:
        label = got["label"].combine_chunks().dictionary_encode()
        names, at = label.dictionary.to_pylist(), label.indices.to_numpy()
        src, dst = got["src"].to_numpy(), got["dst"].to_numpy()
        held = {x: {"src": src[at == i], "dst": dst[at == i]} for i, x in enumerate(names)}
    none = {"src": np.zeros(0, np.int64), "dst": np.zeros(0, np.int64)}
    entered: dict[tuple[str, str], np.ndarray] = {}

    def ends_at(symbol: str, kind: str) -> np.ndarray:
        """Nodes that a symbol's edges lead to; no more than one too many."""
        if (symbol, kind) not in entered:
            ends = table.where(F.col("label") == symbol).select(_ends(kind)[1]).distinct().limit(TAIL_VERTICES + 1).toArrow()
            entered[symbol, kind] = ends.column(0).to_numpy().astype(np.int64)
        return entered[symbol, kind]

    out, layers = {}, {}
    for t in tails:
        key, other = _ends(t.kind)
        inner, outer = moves(t, set(t.core)), moves(t, set(t.layer))
        ends = [held.get(m.symbol, none)[c] for m in inner for c in (key, other)] + [held.get(m.symbol, none)[other] for m in outer]
        ends += [ends_at(m.symbol, t.kind) for m in t.plan.moves if m.from_q == 0 and m.to_q in t.core]
        nodes, wide = np.unique(np.concatenate([*ends, np.zeros(0, np.int64)])), len(t.core)
        n = len(nodes) * wide
        if not 0 < n <= TAIL_VERTICES:
            continue
        at = {q: i for i, q in enumerate(t.core)}
        vertex = lambda x, q: np.searchsorted(nodes, x) * wide + at[q]  # noqa: E731, B023
        a = [vertex(held.get(m.symbol, none)[key], m.from_q) for m in inner]
        b = [vertex(held.get(m.symbol, none)[other], m.to_q) for m in inner]
        reads = np.zeros(n, np.int64)
        every = np.zeros(n, np.int64)
        for m, x in zip(inner, a, strict=True):
            each = np.bincount(x, minlength=n)
            every += each
            reads += each if "view:" in m.symbol else 0
        rows = reached(n, np.concatenate([*a, np.zeros(0, np.int64)]), np.concatenate([*b, np.zeros(0, np.int64)]))
        steps = {q: [] for q in t.layer}  # state: (key of layers, which state of the tail, whether a view)
        for m in outer:
            if (m.symbol, t.kind) not in layers:
                e = held.get(m.symbol, none)
                order = np.argsort(e[key], kind="stable")
                keys, first = np.unique(e[key][order], return_index=True)
                layers[m.symbol, t.kind] = keys, np.append(first, len(order)), e[other][order]
            steps[m.from_q].append(((m.symbol, t.kind), at[m.to_q], "view:" in m.symbol))
        good = np.zeros((len(nodes), wide), bool)
        good[:, [at[q] for q in t.plan.accept if q in at]] = True
        moving = t.plan.end_is if t.kind == "append" else t.plan.start_is
        if moving is not None:
            good[nodes != moving] = False
        fixed = t.plan.start_is if t.kind == "append" else t.plan.end_is
        out[t.plan.name] = (nodes, wide, rows, every - reads, reads, at, steps, good, fixed)
    return {"tails": out, "layers": layers}


def search_tails(held, names: list[str], back: list[bool], pairs: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Of rows (plan, fix, mov, q), those of a seed side by side: the sums of SUMS, or with pairs the pairs (plan, src, dst)."""

    def search(p: int, fix: np.ndarray, mov: np.ndarray, q: np.ndarray, layers: dict) -> tuple:
        nodes, wide, rows, walks, reads, at, steps, good, fixed = held.value["tails"][names[p]]
        order = np.lexsort((mov, q, fix))
        fix, mov, q = fix[order], mov[order], q[order]
        new = np.ones(len(fix), bool)
        new[1:] = (fix[1:] != fix[:-1]) | (mov[1:] != mov[:-1]) | (q[1:] != q[:-1])
        fix, mov, q = fix[new], mov[new], q[new]
        g = v = fresh = n_pairs = 0
        fresh += len(fix)
        who, vertex = [], []
        for state in np.unique(q):
            on = q == state
            f, m = fix[on], mov[on]
            if state in at:
                fresh -= len(f)  # counted with what they reach
                who.append(f)
                vertex.append(np.searchsorted(nodes, m) * wide + at[state])
                continue
            for name, to, view in steps[state]:
                keys, ptr, other = layers[name]
                if not len(keys):
                    continue
                i = np.minimum(np.searchsorted(keys, m), len(keys) - 1)
                ok = keys[i] == m
                i = i[ok]
                cnt = ptr[i + 1] - ptr[i]
                g, v = (g, v + int(cnt.sum())) if view else (g + int(cnt.sum()), v)
                who.append(np.repeat(f[ok], cnt))
                vertex.append(np.searchsorted(nodes, other[np.repeat(ptr[i] - np.cumsum(cnt) + cnt, cnt) + np.arange(cnt.sum())]) * wide + to)
        fixes, at_fix = np.unique(np.concatenate([*who, np.zeros(0, np.int64)]), return_inverse=True)
        n = len(nodes) * wide
        code = np.unique(at_fix * n + np.concatenate([*vertex, np.zeros(0, np.int64)]).astype(np.int64))
        of, vertex = code // n, code % n
        bounds = np.searchsorted(of, np.arange(len(fixes) + 1))
        keep = np.flatnonzero(good.any(axis=1))
        srcs, dsts, lo = [], [], 0
        while lo < len(fixes):  # so many seeds that their rows, packed and not, take some MB
            hi = max(lo + 1, min(lo + max(1, 8_000_000 // n), int(np.searchsorted(bounds, bounds[lo] + 64_000_000 // n, side="right")) - 1))
            bits = np.bitwise_or.reduceat(rows[vertex[bounds[lo] : bounds[hi]]], bounds[lo:hi] - bounds[lo], axis=0)
            full = np.unpackbits(bits, axis=1, count=n)
            times = full.sum(axis=0, dtype=np.int64)
            g, v, fresh = g + int(times @ walks), v + int(times @ reads), fresh + int(times.sum())
            if len(keep):
                hit = (full.reshape(hi - lo, len(nodes), wide)[:, keep, :] & good[keep]).any(axis=2)
                if fixed is not None:
                    hit &= (fixes[lo:hi] == fixed)[:, None]
                n_pairs += int(hit.sum())
                if pairs:
                    i, j = np.nonzero(hit)
                    srcs.append(fixes[lo:hi][i])
                    dsts.append(nodes[keep[j]])
            lo = hi
        return g, v, fresh, n_pairs, srcs, dsts

    def out(p: int, got: tuple) -> Iterator[pa.RecordBatch]:
        g, v, fresh, n_pairs, srcs, dsts = got
        if not pairs:
            yield pa.RecordBatch.from_pydict({"plan": pa.array([p], pa.int32())} | {k: pa.array([x], pa.int64()) for k, x in (("graph", g), ("view", v), ("fresh", fresh), ("pairs", n_pairs))})
            return
        for s, d in zip(srcs, dsts, strict=True):
            a, b = (d, s) if back[p] else (s, d)
            yield pa.RecordBatch.from_pydict({"plan": pa.array(np.full(len(s), p), pa.int32()), "src": pa.array(a, pa.int64()), "dst": pa.array(b, pa.int64())})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        layers = held.value["layers"]

        def parts(cols: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            for p in np.unique(cols[0]):
                on = cols[0] == p
                yield from out(int(p), search(int(p), *(c[on] for c in cols[1:]), layers))

        held_back, size, last = [], 0, None  # rows of a seed that may go on
        for batch in batches:
            cols = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
            if not len(cols[0]):
                continue
            ends = np.flatnonzero((cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1])) + 1
            cut = int(ends[-1]) if len(ends) else 0 if last is not None and last != (cols[0][0], cols[1][0]) else -1
            if cut >= 0 and size + cut >= 50_000:
                yield from parts([np.concatenate(x) for x in zip(*held_back, [c[:cut] for c in cols], strict=True)])
                cols, held_back, size = [c[cut:] for c in cols], [], 0
            held_back.append(cols)
            size, last = size + len(cols[0]), (cols[0][-1], cols[1][-1])
        if size:
            yield from parts([np.concatenate(x) for x in zip(*held_back, strict=True)])

    return run


def run_tails(spark: SparkSession, table: DataFrame, count: dict[str, int], plans: list[FrontierPlan]) -> tuple[list[str], Callable, Callable, Callable] | None:
    """(plans searched here, pairs, ledger, counts), the last three made when called; None if no plan has such a tail.

    table has label, src, dst, without nulls; count the edges of each label.
    """
    tails, held = [], set()
    for t in filter(None, (tail_of(p, count) for p in plans)):
        walked = held | {m.symbol for m in t.plan.moves if m.from_q}
        if sum(count.get(x, 0) for x in walked) <= LOCAL_MOVES:
            tails.append(t)
            held = walked
    if not tails:
        return None
    graphs = graphs_of_tails(table, tails)
    tails = [t for t in tails if t.plan.name in graphs["tails"]]
    if not tails:
        return None
    names, back = [t.plan.name for t in tails], [t.kind == "prepend" for t in tails]
    held = spark.sparkContext.broadcast(graphs)
    first = [(i, m.symbol, m.to_q, t.kind == "prepend") for i, t in enumerate(tails) for m in t.plan.moves if m.from_q == 0]
    start = F.broadcast(spark.createDataFrame(first, "plan int, label string, q int, back boolean"))
    at = table.where(F.col("label").isin(sorted({x[1] for x in first}))).join(start, "label")
    at = at.select("plan", F.when(F.col("back"), F.col("dst")).otherwise(F.col("src")).alias("fix"), F.when(F.col("back"), F.col("src")).otherwise(F.col("dst")).alias("mov"), "q")
    # with an explicit number, no seed is dealt to two tasks
    at = at.repartition(4 * int(spark.conf.get("spark.sql.shuffle.partitions")), "plan", "fix").sortWithinPartitions("plan", "fix")
    name_of = F.element_at(F.array(*map(F.lit, names)), F.col("plan") + 1)
    once: dict[str, list] = {}

    def sums() -> list:
        if "sums" not in once:
            got = at.mapInArrow(search_tails(held, names, back, False), SUMS)
            once["sums"] = sorted(got.groupBy("plan").agg(*(F.sum(c).alias(c) for c in ("graph", "view", "fresh", "pairs"))).collect())
        return once["sums"]

    def ledger() -> list[tuple]:
        enter = [(t.plan.name, "main", 0, *(sum(count.get(m.symbol, 0) for m in t.plan.moves if m.from_q == 0 and ("view:" in m.symbol) == view) for view in (False, True)), 0) for t in tails]
        return enter + [(names[r["plan"]], "main", 1, r["graph"], r["view"], r["fresh"]) for r in sums()]

    def frame() -> DataFrame:
        return at.mapInArrow(search_tails(held, names, back, True), "plan int, src long, dst long").select(name_of.alias("plan"), "src", "dst")

    return names, frame, ledger, lambda: {names[r["plan"]]: r["pairs"] for r in sums() if r["pairs"]}
