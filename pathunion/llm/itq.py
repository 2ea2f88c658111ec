"""Embedding near-dedup: iterative quantisation, multi-index Hamming tables, reranking with the original vectors.

For each length of vectors a rotation of the principal axes is learned on a bounded sample (`sample`, the first vectors
by a hash of their id) so that signs give balanced bits. The code is cut into tables; two vectors are candidates where
some table's substrings differ in one bit at most (a row probes its own bucket and those with one more bit set, so that
each pair meets in one bucket). Candidates are reranked by cosine in double precision. A table's substring has
`table_bits` bits, and more where there are many vectors, up to a third of the code: buckets then keep their size while
the table grows, and a pair at the threshold of 64-bit codes is still met with a probability of 0.94 (0.99 at 16 bits).

Scale. Equal vectors collapse to a class with a count. Only ids and codes are spread over the tables; vectors join the
entries of buckets that hold two or more. A bucket is cut into chunks and chunk meets chunk in one bounded task, which
returns one row per vector (links counted, root of its component inside the task), never pairs. A pair is counted in
the first table in which it meets. The driver holds a rotation for each length; more than `max_lengths` raise.

Defined results: vectors that are null, empty, zero, or with null or non-finite parts, and vectors without a label, link
with nothing and are kept; vectors of different lengths never link; equal vectors (ties) link always; a vector of any
length is taken whole; of rows that repeat an id and a label with different vectors the one with the least hash links;
an empty table gives an empty one; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, read, stage


def fit_itq(x: np.ndarray, bits: int, rounds: int = 40, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """(mean, projection d x bits): principal axes rotated so that sign(x) is as near to x as a rotation allows."""
    mean = x.mean(axis=0)
    c = x - mean
    _, axes = np.linalg.eigh(c.T @ c)
    v = c @ axes[:, ::-1][:, :bits]
    r, _ = np.linalg.qr(np.random.default_rng(seed).standard_normal((bits, bits)))
    for _ in range(rounds):
        u, _, w = np.linalg.svd(np.where(v @ r >= 0, 1.0, -1.0).T @ v)
        r = (u @ w).T
    return mean, axes[:, ::-1][:, :bits] @ r


def codes(x: np.ndarray, mean: np.ndarray, proj: np.ndarray) -> np.ndarray:
    bits = ((x - mean) @ proj >= 0).astype(np.uint64)
    return (bits << np.arange(bits.shape[1], dtype=np.uint64)).sum(axis=1, dtype=np.uint64)


def _unit(vectors: pd.Series) -> np.ndarray:
    """Unit vectors as rows, the shorter ones filled with zeros, which change no cosine."""
    each = [np.asarray(v, dtype=np.float64) for v in vectors]
    most = max(map(len, each))
    x = np.stack([v if len(v) == most else np.pad(v, (0, most - len(v))) for v in each])
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


@dataclass(frozen=True)
class Code:
    """How the vectors of one length are coded: a rotation, and how its bits are cut into tables."""

    mean: np.ndarray
    proj: np.ndarray
    width: int

    @property
    def tables(self) -> int:
        return self.proj.shape[1] // self.width


def table_width(rows: int, bits: int, table_bits: int = 16, bucket: int = 128) -> int:
    """Bits of a table's substring: enough that a bucket holds about `bucket` of rows, from table_bits to bits / 3."""
    return min(bits, max(table_bits, min(bits // 3, math.ceil(math.log2(max(1, rows / bucket))))))


def _entries(of: dict[int, Code]):
    def run(batches):
        for pdf in batches:
            for d, part in pdf.groupby("d"):
                c = of[int(d)]
                code, width = codes(_unit(part["v"]), c.mean, c.proj), c.width
                for t in range(c.tables):
                    sub = (code >> np.uint64(t * width)) & np.uint64((1 << width) - 1)
                    keys, who, own = [sub], [np.arange(len(sub))], [np.ones(len(sub), dtype=bool)]
                    for b in range(width):
                        up = np.flatnonzero((sub >> np.uint64(b)) & np.uint64(1) == 0)
                        keys.append(sub[up] | np.uint64(1 << b))
                        who.append(up)
                        own.append(np.zeros(len(up), dtype=bool))
                    w = np.concatenate(who)
                    yield pd.DataFrame(
                        {"label": part["label"].to_numpy()[w], "d": np.full(len(w), d, np.int32), "t": np.full(len(w), t, np.int32), "bucket": np.concatenate(keys).view(np.int64), "own": np.concatenate(own), "id": part["id"].to_numpy()[w], "code": code[w].view(np.int64)}
                    )

    return run


def _rerank_cell(least: float, width: int, t: int, bucket: np.uint64, ids: np.ndarray, w: np.ndarray, x: np.ndarray, code: np.ndarray, chunk: np.ndarray, across: bool):
    """(ids with links, links counted, root) of one chunk against one chunk; x holds unit vectors."""
    mask = np.uint64((1 << width) - 1)
    near = np.triu(x @ x.T >= least, 1)
    if across:
        near &= chunk[:, None] != chunk[None, :]
    a, b = np.nonzero(near)
    if len(a):
        sub = lambda c, k: (c >> np.uint64(k * width)) & mask
        here = (np.maximum(sub(code[a], t), sub(code[b], t)) == bucket) & (np.bitwise_count(sub(code[a], t) ^ sub(code[b], t)) <= 1) & (ids[a] != ids[b])
        for k in range(t):
            here &= np.bitwise_count(sub(code[a], k) ^ sub(code[b], k)) > 1
        a, b = a[here], b[here]
    if not len(a):
        return None
    links, root = np.zeros(len(ids), dtype=np.int64), np.arange(len(ids))
    np.add.at(links, a, w[b])
    np.add.at(links, b, w[a])
    while True:
        new = root.copy()
        np.minimum.at(new, a, root[b])
        np.minimum.at(new, b, root[a])
        new = new[new]
        if (new == root).all():
            break
        root = new
    hit = links > 0
    return ids[hit], links[hit], ids[root[hit]]


def _rerank(least: float, of: dict[int, Code]):
    """Over rows sorted by cell: one cell after the other, the last one of a batch waiting for the next batch."""
    cell = ["label", "d", "t", "bucket", "i", "j"]

    def cells(pdf: pd.DataFrame) -> pd.DataFrame:
        x = _unit(pdf["v"])
        ids, w, code, chunk = (pdf[c].to_numpy() for c in ("id", "w", "code", "x"))
        code = code.view(np.uint64)
        new = np.ones(len(pdf), dtype=bool)
        keys = [pdf[c].to_numpy() for c in cell]
        new[1:] = np.any([k[1:] != k[:-1] for k in keys], axis=0)
        at = np.append(np.flatnonzero(new), len(pdf))
        out = [
            r
            for p, q in zip(at, at[1:], strict=False)
            if q - p > 1 and (r := _rerank_cell(least, of[int(keys[1][p])].width, int(keys[2][p]), np.uint64(keys[3][p]), ids[p:q], w[p:q], x[p:q], code[p:q], chunk[p:q], keys[4][p] != keys[5][p]))
        ]
        got = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64)] * 3
        return pd.DataFrame({"id": got[0], "n": got[1], "root": got[2]})

    def run(batches):
        held = None
        for pdf in batches:
            if not len(pdf):
                continue
            pdf = pdf if held is None else pd.concat([held, pdf], ignore_index=True)
            last = pdf[cell].iloc[-1]
            tail = (pdf[cell] == last).all(axis=1).to_numpy()
            cut = len(pdf) - int(tail[::-1].argmin()) if not tail.all() else 0
            held = pdf.iloc[cut:]
            if cut:
                yield cells(pdf.iloc[:cut])
        if held is not None:
            yield cells(held)

    return run


def near_vectors(vectors: DataFrame, key: str = "vec_id", embedding: str = "embedding", label: str = "label", least: float = 0.98, table_bits: int = 16, sample: int = 4096, chunk: int = 256, max_lengths: int = 100) -> DataFrame:
    """(key, n_links, component_id, kept) for every row; links are pairs of one label with cosine >= least."""
    e = F.col("e")
    every = vectors.select(F.col(key).cast("long").alias("id"), F.col(label).alias("label"), F.col(embedding).alias("e"))
    finite = ~F.exists(e, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(e, lambda x: x != 0)
    fine = F.coalesce(finite, F.lit(False)) & F.col("label").isNotNull()
    # -0.0 and 0.0 are one value to cosine; both give one class
    good = every.where(fine).withColumn("e", F.transform("e", lambda x: F.when(x == 0, F.lit(0).cast("double")).otherwise(x.cast("double"))))
    member = stage(good.withColumn("h", F.md5(F.to_json(F.struct("e")).cast("binary"))).select("id", "label", F.size("e").alias("d"), "h", "e"), "vecs")
    lengths = member.groupBy("d").count().limit(max_lengths + 1).collect()
    if len(lengths) > max_lengths:
        raise ValueError(f"vectors of more than {max_lengths} lengths: raise max_lengths, the driver holds a rotation for each")
    of = {}
    for d, n in sorted((r["d"], r["count"]) for r in lengths):
        fit = member.where(F.col("d") == d).orderBy(F.xxhash64("id"), "id", "h").limit(sample).select(F.col("e").alias("v")).toPandas()
        bits = min(64, d)
        of[d] = Code(*fit_itq(_unit(fit["v"]), bits), table_width(n, bits, table_bits))
    classes = stage(member.groupBy("label", "d", "h").agg(F.min("id").alias("rep"), F.count("*").alias("w")), "classes")
    heads = classes.groupBy("label", F.col("rep").alias("id")).agg(F.min("h").alias("h"))
    reps = member.join(heads, ["id", "label", "h"]).groupBy("id", "label", "d", "h").agg(F.first("e").alias("v")).join(classes.select("label", "h", "w"), ["label", "h"])
    reps = stage(reps.select("id", "label", "d", "w", "v"), "reps")
    entry = f"label {dict(vectors.dtypes)[label]}, d int, t int, bucket long, own boolean, id long, code long"
    entries = stage(reps.select("id", "label", "d", "v").mapInPandas(_entries(of), entry), "entries")
    cell = ["label", "d", "t", "bucket"]
    busy = entries.groupBy(*cell).agg(F.count("*").alias("n"), F.max("own").alias("any")).where("n > 1 and any").select(*cell, F.ceil(F.col("n") / chunk).cast("int").alias("c"))
    met = entries.join(busy, cell).withColumn("x", F.pmod(F.xxhash64("id"), F.col("c")).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("c") - 1)))
    met = met.select(*cell, F.least("x", "o").alias("i"), F.greatest("x", "o").alias("j"), "x", "id", "code").join(reps.select("id", "label", "w", "v"), ["id", "label"])
    met = met.repartition(*cell, "i", "j").sortWithinPartitions(*cell, "i", "j", "id")
    found = stage(met.mapInPandas(_rerank(least, of), "id long, n long, root long"), "links")
    links = found.groupBy("id").agg(F.sum("n").alias("n"))
    comp = components(found.select(F.col("id").alias("a"), F.col("root").alias("b")))
    per_class = classes.join(links.withColumnRenamed("id", "rep"), "rep", "left").join(comp.withColumnRenamed("id", "rep"), "rep", "left")
    per_class = per_class.select("label", "h", (F.col("w") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    done = member.select("id", "label", "h").join(per_class, ["label", "h"]).select("id", "n_links", "component_id")
    rest = every.where(~fine).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    out = done.unionByName(rest)
    return out.select(F.col("id").alias(key), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def op1_itq(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(read(spark, sf_dir, "embeddings"))
