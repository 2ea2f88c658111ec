"""Hubs of a repetition: what one state of the graph reaches is held once and not again for each seed that reaches it.

A block is a strongly connected set of plan states. Its states times nodes, joined by its moves, are a graph that no seed
is part of. A hub is a vertex of it that many reach and that reaches many. A seed that meets one of those that reach it
reaches all that it reaches: it is noted with its hub, and searched one by one only outside of that. So the search stays
exact whatever hubs are chosen; they decide its work alone.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathunion.plans.ir import FrontierPlan

#: Moves of a block up to which one task looks for its hubs; a larger block is searched without.
BLOCK_MOVES = 4_000_000
_FOUND = "block int, hub long, size long, q int, mov long, down boolean"


def levels_of(plans: list[FrontierPlan], offset: dict[str, int]) -> tuple[dict[int, int], dict[int, int]]:
    """(level of each state, block of each state that lies on a cycle and whose block may have hubs)."""
    level, block = {}, {}
    for p in plans:
        to: dict[int, set[int]] = {q: set() for q in range(p.n_states)}
        for m in p.moves:
            to[m.from_q].add(m.to_q)
        reach = {}
        for q in to:
            seen, todo = set(), [q]
            while todo:
                new = to[todo.pop()] - seen
                seen |= new
                todo += new
            reach[q] = seen
        same = {q: {q} | {x for x in reach[q] if q in reach[x]} for q in to}
        depth: dict[int, int] = {}

        def down(q: int) -> int:  # the longest way from the first state, block by block
            k = min(same[q])
            if k not in depth:
                depth[k] = max((down(m.from_q) + 1 for m in p.moves if m.to_q in same[q] and m.from_q not in same[q]), default=0)
            return depth[k]

        for q in to:
            level[q + offset[p.name]] = down(q)
            kinds = {m.kind for m in p.moves if m.from_q in same[q]}
            if q in reach[q] and p.seed.kind == "all" and len(kinds) == 1:
                block[q + offset[p.name]] = min(same[q]) + offset[p.name]
    return level, block


def _walk(ptr: np.ndarray, adj: np.ndarray, start: int, mark: np.ndarray, stamp: int, free: np.ndarray | None = None) -> np.ndarray:
    """The vertices reached from start, itself included; with free, only through vertices that are free."""
    now, out = np.array([start]), []
    mark[start] = stamp
    while now.size:
        out.append(now)
        lo, n = ptr[now], ptr[now + 1] - ptr[now]
        new = adj[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]
        new = np.unique(new[mark[new] != stamp] if free is None else new[(mark[new] != stamp) & free[new]])
        mark[new] = stamp
        now = new
    return np.concatenate(out)


def find_hubs(moves: pd.DataFrame) -> pd.DataFrame:
    """(block, hub, size, q, mov, down) of one block's moves (q, key) to (to_q, other)."""
    blk = int(moves["block"].iat[0])
    keys, at = np.unique(np.concatenate([moves["key"].to_numpy(), moves["other"].to_numpy()]), return_inverse=True)
    q = np.concatenate([moves["q"].to_numpy(), moves["to_q"].to_numpy()]).astype(np.int64) - blk
    wide = int(q.max()) + 1
    codes, vertex = np.unique(at * wide + q, return_inverse=True)
    n, m = len(codes), len(moves)
    a, b = vertex[:m], vertex[m:]
    sides = []
    for x, y in ((a, b), (b, a)):
        sides += [np.concatenate([[0], np.cumsum(np.bincount(x, minlength=n))]), y[np.argsort(x, kind="stable")]]
    out_ptr, out_adj, in_ptr, in_adj = sides
    score = np.diff(in_ptr) * np.diff(out_ptr)
    order = np.lexsort(((np.arange(n, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(20), -score))
    free, mark, left, parts = np.ones(n, bool), np.full(n, -1), 20 * (n + m) + 10**6, []
    poor = 0  # vertices tried in vain since the last hub
    for stamp, v in enumerate(order[score[order] > 0]):
        if left <= 0 or poor > 2_000:
            break
        if not free[v]:
            continue
        r = _walk(out_ptr, out_adj, v, mark, 2 * stamp)
        left -= len(r)
        poor += 1
        if len(r) < 16:
            continue
        up = _walk(in_ptr, in_adj, v, mark, 2 * stamp + 1, free)
        left -= len(up)
        if len(up) < 4:
            continue
        free[up], poor = False, 0
        for down, vs in ((True, r), (False, up)):
            parts.append(pd.DataFrame({"block": blk, "hub": blk * 10**9 + int(v), "size": len(r), "q": codes[vs] % wide + blk, "mov": keys[codes[vs] // wide], "down": down}))
    none = {c: np.zeros(0, np.int64) for c in ("block", "hub", "size", "q", "mov")} | {"down": np.zeros(0, bool)}
    return pd.concat(parts or [pd.DataFrame(none)])


def steps_of(adjacent: DataFrame, moves: DataFrame, block: dict[int, int]) -> tuple[DataFrame, list[int]]:
    """The blocks' moves (block, q, key) to (to_q, other), and the blocks that one task can hold."""
    of = adjacent.sparkSession.createDataFrame(sorted(block.items()), "q int, block int")
    inner = moves.join(F.broadcast(of), "q").join(F.broadcast(of.toDF("to_q", "block")), ["to_q", "block"])
    steps = adjacent.join(F.broadcast(inner), ["kind", "label"]).select("block", "q", "key", "to_q", "other", F.col("label").contains("view:").alias("view"))
    return steps, [r["block"] for r in steps.groupBy("block").count().collect() if 16 <= r["count"] <= BLOCK_MOVES]


def hubs_of(steps: DataFrame, fit: list[int]) -> DataFrame | None:
    """The hubs of all blocks, each block's by one task; None where no block has few enough moves."""
    return steps.drop("view").where(F.col("block").isin(fit)).groupBy("block").applyInPandas(find_hubs, _FOUND) if fit else None


#: Moves of all blocks, and vertices that hubs reach, up to which tasks search blocks by themselves.
LOCAL_MOVES, LOCAL_REACH = 4_000_000, 10_000_000
#: Marks (seed, vertex) that a task holds at once.
MARKS = 64_000_000


def graphs_of(steps: pd.DataFrame, reach: pd.DataFrame) -> dict[int, tuple]:
    """Each block as arrays: nodes, states a node, first moves, moves, walks and view reads of a vertex, vertices of a hub."""
    out = {}
    for blk, m in steps.groupby("block"):
        movs, at = np.unique(np.concatenate([m["key"].to_numpy(), m["other"].to_numpy()]), return_inverse=True)
        q = np.concatenate([m["q"].to_numpy(), m["to_q"].to_numpy()]).astype(np.int64) - blk
        wide = int(q.max()) + 1
        v = at * wide + q
        a, b = v[: len(m)], v[len(m) :]
        n = len(movs) * wide
        reads = np.bincount(a, weights=m["view"].to_numpy(), minlength=n).astype(np.int64)
        every = np.bincount(a, minlength=n)
        hubs = {h: (np.searchsorted(movs, r["mov"].to_numpy()) * wide + r["q"].to_numpy() - blk).astype(np.int32) for h, r in reach[reach["hub"] // 10**9 == blk].groupby("hub")}
        out[int(blk)] = (movs, wide, np.concatenate([[0], np.cumsum(every)]), b[np.argsort(a, kind="stable")].astype(np.int32), every - reads, reads, hubs)
    return out


def search_of(held) -> Callable[[pd.DataFrame], pd.DataFrame]:
    """Searches a block to its end for some fixed ends: rows of (block, fix, mov, q, hub) that enter it, hub -1 for none.

    Gives the tuples reached outside of their hubs (fresh), and those that entered (not fresh), each with its walks.
    """

    none = lambda: pd.DataFrame({c: np.zeros(0, np.int64) for c in ("fix", "mov", "q", "graph", "view")} | {"fresh": np.zeros(0, bool)})

    def search(rows: pd.DataFrame) -> pd.DataFrame:
        blk = int(rows["block"].iat[0])
        if blk not in held.value:  # no move inside
            return none()
        movs, wide, ptr, adj, walks, reads, hubs = held.value[blk]
        n, parts = len(movs) * wide, []
        at = np.minimum(np.searchsorted(movs, rows["mov"].to_numpy()), len(movs) - 1)
        known = movs[at] == rows["mov"].to_numpy()  # a node that no move of the block meets ends there
        rows, vertex = rows[known], (at * wide + rows["q"].to_numpy() - blk)[known]
        fixes, who = np.unique(rows["fix"].to_numpy(), return_inverse=True)
        hub = np.full(len(fixes), -1)
        hub[who] = rows["hub"].to_numpy()
        some = max(1, MARKS // n)
        for lo in range(0, len(fixes), some):
            hi, masks = min(lo + some, len(fixes)), {}
            mark = np.zeros((hi - lo, n), bool)
            for i, h in enumerate(hub[lo:hi]):
                if h >= 0:
                    if h not in masks:
                        masks[h] = np.zeros(n, bool)
                        masks[h][hubs[h]] = True
                    mark[i] = masks[h]
            mark = mark.ravel()
            own = (who >= lo) & (who < hi)
            now = np.unique((who[own] - lo) * n + vertex[own])
            mark[now] = True
            fresh = False
            while now.size:
                v = now % n
                parts.append(pd.DataFrame({"fix": fixes[now // n + lo], "mov": movs[v // wide], "q": v % wide + blk, "graph": walks[v], "view": reads[v], "fresh": fresh}))
                cnt = ptr[v + 1] - ptr[v]
                new = np.repeat(now - v, cnt) + adj[np.repeat(ptr[v] - np.cumsum(cnt) + cnt, cnt) + np.arange(cnt.sum())]
                now, fresh = np.unique(new[~mark[new]]), True
                mark[now] = True
        return pd.concat(parts or [none()])

    return search
