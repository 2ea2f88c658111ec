"""MinHash near-dedup with SetSketch registers.

Each document's shingle set becomes `bands * rows` registers: the minimum of an exponential variate per register on an
exponential scale of base b, truncated to two bytes. Registers merge by maximum and agree with a probability that grows
with the Jaccard similarity; equal bands make candidates, a joint likelihood of the register comparisons estimates the
similarity, and what passes is verified on the full sets.

Scale. Equal shingle sets collapse first, so a group of copies is one class. In a band bucket each class is compared
with one leader (linear, never all pairs); those links are contracted to components. Where the members of a leader's
buckets are still of several components, they meet block by block on their full sets, only across components, and a
block gives out a forest of the links it finds. So each pair of a bucket is decided exactly or lies in one component
already: no cap, nothing dropped, and no table of pairs. Joins on a hot class, bucket or leader are salted by its exact
count; empty texts take part in no join.

Defined results: null, empty or blank text has an empty set and links with nothing (two empty texts neither); fewer
words than a shingle make one shingle of all of them; very long texts are taken whole; a row with a null key is kept
and has a null component; repeated rows with one key are one vertex of the graph, and where their texts differ the one
with the least hash speaks for it (each row counts its own shingles); extra columns are ignored, whatever their names;
an empty table gives an empty one.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, free_name, join_unique, read, stage
from .shingles import mix64, shingle_hashes

BASE, RATE, TOP = 1.001, 20.0, 65_534
ROWS = 6


def bands_for(threshold: float, rows: int = ROWS, miss: float = 1e-6) -> int:
    """Bands that miss a pair at the threshold with probability `miss` at most."""
    return math.ceil(math.log(miss) / math.log1p(-(threshold**rows)))


def _multipliers(m: int) -> tuple[np.ndarray, np.ndarray]:
    i = np.arange(1, m + 1, dtype=np.uint64)
    return mix64(i * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1), mix64(i * np.uint64(0xC2B2AE3D27D4EB4F))


def registers(hashes: np.ndarray, m: int) -> np.ndarray:
    """uint16[m]; the sketch of a union is the elementwise maximum."""
    a, b = _multipliers(m)
    low = np.full(m, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(hashes), 1024):
        np.minimum(low, (hashes[at : at + 1024, None] * a + b).min(axis=0), out=low)
    u = (low.astype(np.float64) + 1.0) / 2.0**64
    x = -np.log1p(-np.minimum(u, 1 - 2.0**-53)) / RATE  # the least of n exponential variates
    return np.clip(np.floor(1 - np.log(x) / math.log(BASE)) + 20_000, 0, TOP + 1).astype(np.uint16)


def estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Most likely Jaccard similarity for register rows a, b (n x m) of sets of known sizes na, nb."""
    up, down = (a > b).sum(1).astype(float), (a < b).sum(1).astype(float)
    same = a.shape[1] - up - down
    u = na / (na + nb)
    v = 1 - u
    c, log_b = (BASE - 1) / BASE, math.log(BASE)
    p = lambda x: -np.log1p(-np.clip(x, 0, 1) * c) / log_b
    lo, hi = np.zeros(len(u)), np.minimum(u / v, v / u)

    def like(j: np.ndarray) -> np.ndarray:
        pu, pd_ = p(u - v * j), p(v - u * j)
        e = 1e-12
        return up * np.log(pu + e) + down * np.log(pd_ + e) + same * np.log(np.maximum(1 - pu - pd_, 0) + e)

    g = (math.sqrt(5) - 1) / 2
    for _ in range(24):
        x, y = hi - g * (hi - lo), lo + g * (hi - lo)
        left = like(x) > like(y)
        hi, lo = np.where(left, y, hi), np.where(left, lo, x)
    return (lo + hi) / 2


def slack(threshold: float, m: int) -> float:
    """Estimates within six standard errors below the threshold are verified."""
    return 6 * math.sqrt(threshold * (1 - threshold) / m)


def _sketches(k: int, m: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, key, sketch = [], [], []
            for t in batch.column(1).to_pylist():
                h = shingle_hashes(t, k)
                n.append(len(h))
                d = xxhash.xxh3_128_digest(h.tobytes())
                key.append(d if len(h) else None)
                sketch.append(registers(h, m).tobytes() if len(h) else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array(n, pa.int64()), pa.array(key, pa.binary()), pa.array(sketch, pa.binary())], ["id", "th", "n", "set_key", "sketch"]
            )

    return run


def _band_keys(m: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            s = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype=np.uint16).reshape(-1, m)
            bands = m // rows
            acc = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64), (len(s), bands)).copy()
            for r in range(rows):
                acc = mix64(acc * np.uint64(0x9E3779B97F4A7C15) + s[:, r::rows].astype(np.uint64) + np.uint64(1))
            ids = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), bands)
            yield pa.RecordBatch.from_arrays([pa.array(acc.ravel().view(np.int64)), pa.array(ids)], ["bucket", "id"])

    return run


def _estimated(threshold: float, m: int):
    least = threshold - slack(threshold, m)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b, na, nb, sa, sb = (batch.column(i) for i in range(6))
            x, y = (np.frombuffer(b"".join(s.to_pylist()), dtype=np.uint16).reshape(-1, m) for s in (sa, sb))
            ok = estimate(x, y, na.to_numpy().astype(float), nb.to_numpy().astype(float)) >= least
            yield pa.RecordBatch.from_arrays([a, b], ["a", "b"]).filter(pa.array(ok))

    return run


def _across(percent: int):
    """Block against block on full sets: links between different components, as a forest (no more rows than members)."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id").drop_duplicates("id").reset_index(drop=True)
        ids, comp = pdf["id"].to_numpy(), pdf["comp"].to_numpy()
        values, at = np.unique(comp, return_inverse=True)
        few = np.flatnonzero(at != np.bincount(at).argmax())  # members of the largest component meet the others from their side
        n = pdf["s"].map(len).to_numpy()
        owner = np.repeat(np.arange(len(ids)), n)
        grams, col, df = np.unique(np.concatenate(pdf["s"].to_list()), return_inverse=True, return_counts=True)
        shared = df[col] > 1
        owner, col = owner[shared], np.cumsum(df > 1)[col[shared]] - 1
        order = np.argsort(col, kind="stable")
        owner, col = owner[order], col[order]
        both = np.zeros((len(few), len(ids)), dtype=np.float32)
        for lo in range(0, int(col[-1]) + 1 if len(col) else 0, 8192):
            i, j = np.searchsorted(col, [lo, lo + 8192])
            m = np.zeros((len(ids), 8192), dtype=np.float32)
            m[owner[i:j], col[i:j] - lo] = 1
            both += m[few] @ m.T
        inter = both.astype(np.int64)
        ok = (100 * inter >= percent * (n[few][:, None] + n[None, :] - inter)) & (at[few][:, None] != at[None, :])
        root = np.arange(len(values))
        out_a, out_b = [], []

        def find(x: int) -> int:
            while root[x] != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        for r, c in zip(*np.nonzero(ok), strict=True):
            x, y = find(at[few[r]]), find(at[c])
            if x != y:
                root[max(x, y)] = min(x, y)
                out_a.append(ids[few[r]])
                out_b.append(ids[c])
        return pd.DataFrame({"a": np.array(out_a, dtype=np.int64), "b": np.array(out_b, dtype=np.int64)})

    return run


def _sets(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_hashes(t, k).view(np.int64) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.list_(pa.int64()))], ["id", "s"])

    return run


def _with_counts(rows: DataFrame, key: str, payload: DataFrame) -> tuple[DataFrame, int]:
    """(payload with _n, how many rows have its key; the number of rows): the right side of join_unique."""
    n = stage(rows.groupBy(key).agg(F.count("*").alias("_n")), "counts")
    return payload.join(n, key), n.agg(F.sum("_n")).first()[0] or 0


def _sets_of(ids: DataFrame, docs: DataFrame, reps: DataFrame, k: int) -> DataFrame:
    """(id, s): the full set of each of these vertices, from the text that speaks for it; staged."""
    asked = ids.join(reps.select("id", "th"), "id")
    return stage(docs.join(asked, ["id", "th"], "left_semi").select("id", "text").mapInArrow(_sets(k), "id long, s array<long>"), "sets")


def verify(pairs: DataFrame, docs: DataFrame, reps: DataFrame, k: int, threshold: tuple[int, int]) -> DataFrame:
    """The pairs (a, b) with threshold[1] * |intersection| >= threshold[0] * |union| on the full sets of docs."""
    sets = _sets_of(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), docs, reps, k)
    lead, total = _with_counts(pairs, "a", sets.select(F.col("id").alias("a"), F.col("s").alias("sa")).dropDuplicates(["a"]))
    both = join_unique(pairs.join(sets.select(F.col("id").alias("b"), F.col("s").alias("sb")), "b"), lead, "a", "_n", total)
    both = both.withColumn("i", F.size(F.array_intersect("sa", "sb")).cast("long"))
    return both.where(F.lit(threshold[1]) * F.col("i") >= F.lit(threshold[0]) * (F.size("sa") + F.size("sb") - F.col("i"))).select("a", "b")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = 5, percent: int = 80, block: int = 512, block_grams: int = 1 << 20) -> DataFrame:
    """(key, n_shingles, component_id, kept) per row of docs; links where 100 * intersection >= percent * union."""
    threshold = percent / 100
    bands = bands_for(threshold)
    m = bands * ROWS
    ids = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text"), F.xxhash64(F.col(text)).alias("th"))
    sk = stage(ids.mapInArrow(_sketches(k, m), "id long, th long, n long, set_key binary, sketch binary"), "sketch")
    some = F.col("set_key").isNotNull() & F.col("id").isNotNull()
    classes = stage(sk.where(some).groupBy("set_key").agg(F.min("id").alias("rep"), F.count("*").alias("_n")), "classes")
    total = classes.agg(F.sum("_n")).first()[0] or 0
    member = join_unique(sk.where(some).select("id", "n", "set_key"), classes, "set_key", "_n", total).select("id", "n", "rep")
    member = stage(member.unionByName(sk.where(~some).select("id", "n", F.lit(None).cast("long").alias("rep"))), "member")
    # one row for each vertex: of several texts the one with the least hash
    reps = sk.where(some).join(member.where("id = rep").select("id").distinct(), "id").groupBy("id").agg(F.min(F.struct("th", "n", "sketch")).alias("x"))
    reps = stage(reps.select("id", "x.th", "x.n", "x.sketch"), "reps")
    buckets = reps.select("id", "sketch").mapInArrow(_band_keys(m, ROWS), "bucket long, id long")
    shared = stage(buckets.groupBy("bucket").agg(F.min("id").alias("lead"), F.count("*").alias("_n")).where("_n > 1"), "shared")
    total = shared.agg(F.sum("_n")).first()[0] or 0
    pairs = join_unique(buckets, shared, "bucket", "_n", total).where("id != lead").select(F.col("lead").alias("a"), F.col("id").alias("b")).distinct()
    pairs = stage(pairs, "pairs")
    side = lambda x: reps.select(F.col("id").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))
    lead, total = _with_counts(pairs, "a", side("a"))
    stars = join_unique(pairs.join(side("b"), "b"), lead, "a", "_n", total).select("a", "b", "na", "nb", "sa", "sb").mapInArrow(_estimated(threshold, m), "a long, b long")
    links = stage(verify(stage(stars, "stars"), ids, reps, k, (percent, 100)), "links")
    first = components(links)
    # All members of the buckets of one leader meet in blocks where they are still of several components.
    at = pairs.unionByName(pairs.select("a", F.col("a").alias("b")).distinct()).select(F.col("a").alias("lead"), F.col("b").alias("id"))
    at = stage(at.join(first, "id", "left").select("lead", "id", F.coalesce("component", "id").alias("comp")).join(reps.select("id", "n"), "id"), "meet")
    leads = at.groupBy("lead").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1"), F.count("*").alias("_n"), F.sum("n").alias("grams"))
    leads = stage(leads, "leads")
    total = leads.agg(F.sum("_n")).first()[0] or 0
    n_blocks = F.greatest(F.ceil(F.col("_n") / block), F.ceil(F.col("grams") / block_grams)).cast("int")
    open_ = leads.where("c0 != c1 and _n > 2").select("lead", "_n", n_blocks.alias("_nb"))
    at = stage(join_unique(at, open_, "lead", "_n", total).select("lead", "id", "comp", "_nb"), "open")
    sets = _sets_of(at.select("id").distinct(), ids, reps, k).dropDuplicates(["id"])
    at = at.withColumn("_x", F.pmod(F.xxhash64("id"), F.col("_nb")).cast("int")).withColumn("_o", F.explode(F.sequence(F.lit(0), F.col("_nb") - 1)))
    at = at.select("lead", F.least("_x", "_o").alias("i"), F.greatest("_x", "_o").alias("j"), "id", "comp").join(sets, "id")
    more = stage(at.groupBy("lead", "i", "j").applyInPandas(_across(percent), "a long, b long"), "more")
    links = links.unionByName(more)
    final = components(links).withColumnRenamed("id", "rep")
    out = member.where("rep is not null").join(final, "rep", "left").select("id", "n", F.coalesce("component", "rep").alias("component_id"))
    out = out.unionByName(member.where("rep is null").select("id", "n", F.col("id").alias("component_id")))
    return out.select(F.col("id").alias(key), F.col("n").alias("n_shingles"), "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs that stay: the smallest key of each component, with all columns; rows without a key stay."""
    name = free_name("gone", docs.columns)
    gone = near_duplicates(docs, key, text, k, percent).where("not kept").select(F.col(key).alias(name)).distinct()
    return docs.join(gone, docs[key].cast("long") == gone[name], "left_anti")


def op8_set_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read(spark, sf_dir, "documents"), k=3, percent=85)
