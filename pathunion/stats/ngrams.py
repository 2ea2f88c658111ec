"""Label statistics: counts, distinct ends, and numbers of label paths without building the paths."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathunion.sources.staging import stage, unstage

#: Degrees of nodes (nodes times symbols) up to which the tasks hold them all, to weigh an edge by both its ends.
DEGREES = 32_000_000


def label_stats(edges: DataFrame) -> DataFrame:
    """(label, edges, distinct_src, distinct_dst, self_loops)."""
    return edges.groupBy("label").agg(
        F.count("*").alias("edges"), F.count_distinct("src").alias("distinct_src"), F.count_distinct("dst").alias("distinct_dst"), F.count_if(F.col("src") == F.col("dst")).alias("self_loops")
    )


def bigram_stats(edges: DataFrame, keep_nodes: tuple[int, int] = (1, 1)) -> DataFrame:
    """(first, second, paths): two-edge paths of each label pair, from in- and out-degrees at their middle node.

    keep_nodes (r, m) keeps r of m nodes by hash and scales up: a sample for very large graphs.
    """
    r, m = keep_nodes
    kept = lambda c: F.pmod(F.xxhash64(c), F.lit(m)) < r
    into = edges.where(kept("dst")).groupBy(F.col("dst").alias("mid"), F.col("label").alias("first")).agg(F.count("*").alias("i"))
    from_ = edges.where(kept("src")).groupBy(F.col("src").alias("mid"), F.col("label").alias("second")).agg(F.count("*").alias("o"))
    total = F.sum(F.col("i") * F.col("o"))
    return into.join(from_, "mid").groupBy("first", "second").agg((total if r == m else F.round(total * m / r)).cast("long").alias("paths"))


def trigram_stats(edges: DataFrame) -> DataFrame:
    """(first, second, third, paths): each middle edge weighs in-degree of its source times out-degree of its target."""
    into = edges.groupBy(F.col("dst").alias("src"), F.col("label").alias("first")).agg(F.count("*").alias("i"))
    from_ = edges.groupBy(F.col("src").alias("dst"), F.col("label").alias("third")).agg(F.count("*").alias("o"))
    return edges.withColumnRenamed("label", "second").join(into, "src").join(from_, "dst").groupBy("first", "second", "third").agg(F.sum(F.col("i") * F.col("o")).alias("paths"))


@dataclass(frozen=True)
class LabelStats:
    """Collected statistics: one row per label, pair and triple of labels, however large the graph."""

    count: dict[str, int]
    srcs: dict[str, int]
    dsts: dict[str, int]
    bigram: dict[tuple[str, str], int]
    trigram: dict[tuple[str, str, str], int] = field(default_factory=dict)

    @classmethod
    def collect(cls, edges: DataFrame) -> LabelStats:
        """As label_stats, bigram_stats and trigram_stats over the edges and their inverses give them.

        A node's degrees by symbol make all three: i paths in by a symbol are i edges out by its inverse.
        """
        count = {r["label"]: r["count"] for r in edges.where("label is not null").groupBy("label").count().collect()}
        labels = sorted(count)
        n, spark = len(labels), edges.sparkSession
        symbols = [*labels, *("^" + x for x in labels)]
        if not n:
            return cls({}, {}, {}, {})
        at = (F.array_position(F.array(*map(F.lit, labels)), F.col("label")) - 1).cast("int")
        ends = edges.select(F.col("src").alias("node"), at.alias("s")).unionAll(edges.select(F.col("dst").alias("node"), (at + n).alias("s"))).where("node is not null and s is not null")
        ends = ends.groupBy("node", "s").count().groupBy("node").agg(*(F.sum(F.when(F.col("s") == i, F.col("count")).otherwise(0)).alias(f"d{i}") for i in range(2 * n)))
        held = stage(ends, "degrees")
        nodes = held.count()
        met, seen = np.zeros((2 * n, 2 * n), object), np.zeros(2 * n, np.int64)
        for r in held.mapInArrow(_met, "i int, j int, paths long").groupBy("i", "j").agg(F.sum("paths").alias("paths")).collect():
            if r["j"] < 0:
                seen[r["i"]] = r["paths"]
            else:
                met[r["i"], r["j"]] = r["paths"]
        back = [*range(n, 2 * n), *range(n)]  # a symbol's inverse
        c = count | {"^" + x: k for x, k in count.items()}
        s, d = ({x: int(seen[k[i]]) for i, x in enumerate(symbols)} for k in (range(2 * n), back))
        b = {(x, y): int(met[back[i], j]) for i, x in enumerate(symbols) for j, y in enumerate(symbols) if met[back[i], j]}
        if nodes * 2 * n > DEGREES:
            unstage(held)
            both = edges.select("src", "label", "dst").unionAll(edges.select(F.col("dst").alias("src"), F.concat(F.lit("^"), "label").alias("label"), F.col("src").alias("dst")))
            return cls(c, s, d, b, {(r["first"], r["second"], r["third"]): r["paths"] for r in trigram_stats(both).collect()})
        got = held.toArrow()
        unstage(held)
        keys = got["node"].to_numpy()
        order = np.argsort(keys)
        table = np.empty((len(keys), 2 * n), np.int64)
        for i in range(2 * n):
            table[:, i] = got[f"d{i}"].to_numpy()
        table = table[order]
        table = table.astype(np.int32) if table.max(initial=0) < 2**31 else table
        held_all = spark.sparkContext.broadcast((keys[order], table))
        rows = edges.select("src", "dst", at.alias("s")).where("src is not null and dst is not null and s is not null")
        rows = rows.mapInArrow(_weighed(held_all, n), "s int, i int, j int, paths long").groupBy("s", "i", "j").agg(F.sum("paths").alias("paths")).collect()
        held_all.destroy()
        t = {}
        for r in rows:  # before the edge's source by i's inverse, after its target by j; and the other way through the edge
            t[symbols[back[r["i"]]], labels[r["s"]], symbols[r["j"]]] = r["paths"]
            t[symbols[back[r["j"]]], "^" + labels[r["s"]], symbols[r["i"]]] = r["paths"]
        return cls(c, s, d, b, t)


def _gram(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """x transposed times y, exactly: by floats where all sums stay below 2**53."""
    if float(x.max(initial=0)) * float(y.max(initial=0)) * max(1, len(x)) < 2**53:
        return (x.T.astype(np.float64) @ y.astype(np.float64)).astype(np.int64)
    return x.T.astype(np.int64) @ y.astype(np.int64)


def _met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sums over nodes of the products of two degrees; with j -1, the nodes where a degree is not zero."""
    for b in batches:
        x = np.stack([b.column(k).to_numpy() for k in range(1, b.num_columns)], axis=1)
        g = np.column_stack([_gram(x, x), (x > 0).sum(axis=0)])
        i, j = np.nonzero(g)
        yield pa.RecordBatch.from_pydict({"i": pa.array(i, pa.int32()), "j": pa.array(np.where(j < x.shape[1], j, -1), pa.int32()), "paths": pa.array(g[i, j], pa.int64())})


def _weighed(held, n: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """For the edges of a label s, sums of a degree of the source times one of the target."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, table = held.value
        sums = np.zeros((n, 2 * n, 2 * n), np.int64)
        for batch in batches:
            src, dst, s = (batch.column(k).to_numpy() for k in range(3))
            for x in np.unique(s):
                on = s == x
                sums[x] += _gram(table[np.searchsorted(keys, src[on])], table[np.searchsorted(keys, dst[on])])
        s, i, j = np.nonzero(sums)
        yield pa.RecordBatch.from_pydict({"s": pa.array(s, pa.int32()), "i": pa.array(i, pa.int32()), "j": pa.array(j, pa.int32()), "paths": pa.array(sums[s, i, j], pa.int64())})

    return run
