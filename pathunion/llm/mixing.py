"""Mixing sources to target weights through a multivariate-hypergeometric splitting tree.

A source's documents are dealt into blocks by hash. Its target asks for whole passes over the source and a rest; the
rest takes blocks in a seeded order while they fit, goes on with later blocks that still fit, and the first
`edge_blocks` of the others give the documents that fit best, so documents stay whole. The block draws of all sources are then split among the output shards: at each node of a binary tree a
multivariate-hypergeometric draw deals the exact quotas to the left and the right half. A source's permuted draws go to
the shards in disjoint runs of those lengths, and a shard is shuffled by a seeded key.

On the driver are one row per source and counts per (source, shard); `max_sources` states that bound and more sources
raise. Blocks of a source are at most 65,536 rows for any size of it.

Defined results: null text has size 0 and is never needed by a quota but rides along in its block; a null source is a
source of its own, last in order; no words at all give targets of 0; an empty table gives an empty one; repeated rows
with equal keys (null keys too) in one source fall in one block and are drawn together; ties go by the hash of the key;
very long documents stay whole, so a source whose quota is smaller than its shortest document stays short; extra columns
are ignored, or kept by `mixed_documents`, whatever their names.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD, read, stage


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def fill_targets(sizes: list[int], weights: list[int], most: float = 3.0) -> list[float]:
    """Shares of sum(sizes) by weight, none above most x its own size; what is above goes to the others by weight."""
    total, out, open_ = float(sum(sizes)), [0.0] * len(sizes), [i for i, s in enumerate(sizes) if s > 0]
    left = total
    while open_:
        w = sum(weights[i] for i in open_)
        full = [i for i in open_ if left * weights[i] / w >= most * sizes[i]]
        if not full:
            for i in open_:
                out[i] = left * weights[i] / w
            break
        for i in full:
            out[i] = float(most * sizes[i])
        left -= sum(out[i] for i in full)
        open_ = [i for i in open_ if i not in set(full)]
    return out


def split_tree(quotas: list[int], shards: int, seed: int = 0) -> np.ndarray:
    """counts[source, shard]: exact rows and columns sums (shards differ by one draw at most)."""
    quotas = np.asarray(quotas, dtype=np.int64)
    total = int(quotas.sum())
    sizes = [total // shards + (s < total % shards) for s in range(shards)]
    out = np.zeros((len(quotas), shards), dtype=np.int64)

    def cut(q: np.ndarray, lo: int, hi: int) -> None:
        if hi - lo == 1:
            out[:, lo] = q
            return
        mid = (lo + hi) // 2
        rng = np.random.default_rng(int.from_bytes(hashlib.blake2b(f"{seed}/{lo}/{hi}".encode(), digest_size=8).digest(), "big"))
        left = rng.multivariate_hypergeometric(q, sum(sizes[lo:mid]), method="marginals") if q.sum() else q * 0
        cut(left, lo, mid)
        cut(q - left, mid, hi)

    cut(quotas, 0, shards)
    return out


def _best_fit(pdf: pd.DataFrame) -> pd.DataFrame:
    """Documents of one boundary block that fill its quota: largest first, whatever still fits."""
    left, take = int(pdf["_left"].iloc[0]) if len(pdf) else 0, []
    pdf = pdf.sort_values(["size", "_k"], ascending=[False, True], kind="stable").reset_index(drop=True)
    for s in pdf["size"]:
        take.append(0 < s <= left)
        left -= s if take[-1] else 0
    rest = pdf.index[~np.array(take, dtype=bool) & (pdf["size"] > 0).to_numpy()] if len(pdf) else []
    if len(rest) and (near := min(rest, key=lambda i: (pdf["size"][i], i))) is not None and pdf["size"][near] < 2 * left:
        take[near] = True  # over by less than what is missing
    return pdf.assign(_take=np.array(take, dtype=bool))[["_k", "_take"]]


def _deal(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", shards: int = 16, seed: int = 0, block_docs: int = 256, most: int = 3, max_sources: int = 100_000, edge_blocks: int = 8, passes_over_blocks: int = 3) -> tuple[DataFrame, DataFrame]:
    """(per document: key, _s, sid, block, _k, size, source_size, target, times), (per block: sid, block, _shards by draw)."""
    spark = docs.sparkSession
    base = stage(docs.select(F.col(key), F.col(source).alias("_s"), word_count(F.col(text)).alias("size"), F.xxhash64(F.lit(seed), F.col(key)).alias("_k")), "mix")
    rows = base.groupBy("_s").agg(F.sum("size").alias("words"), F.count("*").alias("docs")).limit(max_sources + 1).collect()
    if len(rows) > max_sources:
        raise ValueError(f"more than {max_sources} sources: raise max_sources, the driver holds a row for each")
    rows.sort(key=lambda r: (r["_s"] is None, r["_s"] or ""))
    sizes = [int(r["words"]) for r in rows]
    targets = fill_targets(sizes, [1 + i % 3 for i in range(len(rows))], most)
    passes = [min(most, int((t + 1e-6) // s)) if s else 0 for t, s in zip(targets, sizes, strict=True)]
    left = [round(t) - p * s for t, p, s in zip(targets, passes, sizes, strict=True)]
    blocks = [max(1, min(1 << 16, -(-r["docs"] // block_docs))) for r in rows]
    info = spark.createDataFrame(
        [(i, r["_s"], s, t, p, max(0, x), b) for i, (r, s, t, p, x, b) in enumerate(zip(rows, sizes, targets, passes, left, blocks, strict=True))],
        "sid int, _src string, source_size long, target double, passes int, rest long, n_blocks int",
    )
    lit = base.join(F.broadcast(info), F.col("_s").eqNullSafe(F.col("_src"))).withColumn("block", F.pmod(F.col("_k"), F.col("n_blocks")).cast("int"))
    by_block = lit.groupBy("sid", "block").agg(F.sum("size").alias("w"), F.first("rest").alias("rest"), F.first("passes").alias("passes"))
    order = F.xxhash64(F.lit(seed), F.lit("order"), "sid", "block")
    of, so_far = Window.partitionBy("sid"), Window.partitionBy("sid").orderBy(order, "block")
    kept = by_block.select("*", F.lit(False).alias("_whole"), F.col("rest").alias("_left"))
    for _ in range(passes_over_blocks):  # in order while they fit; then those among the others that still fit
        fits = ~F.col("_whole") & (F.col("w") <= F.col("_left"))
        kept = kept.withColumn("_c", F.sum(F.when(fits, F.col("w"))).over(so_far)).withColumn("_whole", F.col("_whole") | (fits & (F.col("_c") <= F.col("_left"))))
        kept = kept.withColumn("_left", F.col("rest") - F.coalesce(F.sum(F.when(F.col("_whole"), F.col("w"))).over(of), F.lit(0)))
    kept = kept.withColumn("_n", F.sum((~F.col("_whole")).cast("int")).over(so_far))
    part = F.when(F.col("_whole"), "whole").when((F.col("_left") > 0) & (F.col("_n") <= edge_blocks), "edge").otherwise("none")
    kept = stage(kept.select("sid", "block", part.alias("part"), "_left", "passes"), "mixblocks")
    edge = lit.join(kept.where("part = 'edge'").select("sid", "block", "_left"), ["sid", "block"]).select("sid", "_left", "size", "_k")
    chosen = edge.groupBy("sid").applyInPandas(lambda p: _best_fit(p).assign(sid=p["sid"].iloc[0])[["sid", "_k", "_take"]], "sid int, _k long, _take boolean").where("_take").select("sid", "_k").distinct()
    got = lit.join(kept.where("part = 'whole'").select("sid", "block", F.lit(1).alias("_w")), ["sid", "block"], "left")
    got = got.join(chosen.withColumn("_e", F.lit(1)), ["sid", "_k"], "left")
    times = F.col("passes") + F.coalesce("_w", F.lit(0)) + F.when(F.col("passes") < most, F.coalesce("_e", F.lit(0))).otherwise(0)
    per_doc = got.withColumn("times", F.least(times, F.lit(most)).cast("int"))
    # Draws: pass by pass, blocks in the seeded order of that pass; disjoint runs of them go to the shards.
    n_draws = F.least(F.col("passes") + (F.col("part") != "none").cast("int"), F.lit(most))
    draws = kept.where(n_draws > 0).select("sid", "block", F.explode(F.sequence(F.lit(1), n_draws)).alias("draw"))
    seen = draws.groupBy("sid").count().collect()
    quota = [0] * len(rows)
    for r in seen:
        quota[r["sid"]] = r["count"]
    dealt = split_tree(quota, shards, seed).cumsum(axis=1)
    bounds = spark.createDataFrame([(i, [int(x) for x in dealt[i]]) for i in range(len(rows))], "sid int, bounds array<long>")
    deal = Window.partitionBy("sid").orderBy("draw", F.xxhash64(F.lit(seed), "sid", "draw", "block"), "block")
    placed = draws.withColumn("_n", F.row_number().over(deal) - 1).join(F.broadcast(bounds), "sid")
    placed = placed.select("sid", "block", "draw", F.size(F.filter("bounds", lambda b: b <= F.col("_n"))).alias("shard"))
    runs = placed.groupBy("sid", "block").agg(F.sort_array(F.collect_list(F.struct("draw", "shard"))).alias("_shards"))
    runs = stage(runs.select("sid", "block", F.transform("_shards", lambda x: x["shard"]).alias("_shards")), "mixdeal")
    return per_doc.select(key, "_s", "sid", "block", "_k", "size", "source_size", "target", "times"), runs


def _drawn(rows: DataFrame, runs: DataFrame, seed: int) -> DataFrame:
    """Rows with the shard and the shuffle key of each of their draws, in the order of the draws; none has empty arrays."""
    shards = F.when(F.col("times") > 0, F.slice("_shards", F.lit(1), F.col("times"))).otherwise(F.array().cast("array<int>"))
    out = rows.join(runs, ["sid", "block"], "left").withColumn("shards", shards).drop("_shards")
    return out.withColumn("shuffle_keys", F.transform("shards", lambda s, i: F.xxhash64(F.lit(seed), s, "_k", (i + 1).cast("int"))))


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source", shards: int = 16, seed: int = 0, block_docs: int = 256, most: int = 3, max_sources: int = 100_000) -> tuple[DataFrame, DataFrame]:
    """(per document: key, size, source_size, target, times, taken, shards, shuffle_keys), (draws: key, draw, shard, shuffle_key)."""
    per_doc, runs = _deal(docs, key, text, source, shards, seed, block_docs, most, max_sources)
    taken = _drawn(per_doc, runs, seed).withColumn("taken", F.size("shards") * F.col("size"))  # what the shards draw
    taken = taken.select(key, "size", "source_size", "target", "times", "taken", "shards", "shuffle_keys")
    draws = taken.select(key, "shuffle_keys", F.posexplode("shards").alias("_i", "shard"))
    return taken, draws.select(key, (F.col("_i") + 1).alias("draw"), "shard", F.element_at("shuffle_keys", F.col("_i") + 1).alias("shuffle_key"))


def _drawn_rows(docs: DataFrame, key: str, seed: int, shards: int, source: str = "source") -> DataFrame:
    """(_row: the columns of docs, draw, shard, shuffle_key) for each draw of each row; rows that share key and source share draws."""
    per_doc, runs = _deal(docs, key, source=source, shards=shards, seed=seed)
    some = per_doc.where("times > 0").select(F.col(key).alias("_key"), "_s", "sid", "block", "_k", "times").distinct()
    some = _drawn(some, runs, seed).select("_key", "_s", "shards", "shuffle_keys")
    packed = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("_row"), F.col(key).alias("_key0"), F.col(source).alias("_s0"))
    out = packed.join(some, F.col("_key0").eqNullSafe(F.col("_key")) & F.col("_s0").eqNullSafe(F.col("_s")))
    out = out.select("_row", "shuffle_keys", F.posexplode("shards").alias("_i", "shard"))
    return out.select("_row", (F.col("_i") + 1).alias("draw"), "shard", F.element_at("shuffle_keys", F.col("_i") + 1).alias("shuffle_key"))


def mixed_documents(docs: DataFrame, key: str = "doc_id", seed: int = 0, shards: int = 16, salts: int = 64) -> DataFrame:
    """The mix itself: a row of docs for each draw, all their columns, dealt by shard and salt; each task's rows are shuffled."""
    out = _drawn_rows(docs, key, seed, shards).repartition("shard", F.pmod("shuffle_key", F.lit(salts)))
    return out.sortWithinPartitions("shuffle_key").select("_row.*")


def write_mix(docs: DataFrame, path: str, key: str = "doc_id", seed: int = 0, files_per_shard: int = 8) -> None:
    """Writes the mix as Parquet by shard, each file shuffled by the seeded key."""
    if {"draw", "shard", "shuffle_key"} & {c.lower() for c in docs.columns}:
        raise ValueError("the columns draw, shard and shuffle_key are written beside those of docs: rename docs' own")
    out = _drawn_rows(docs, key, seed, 16).select("_row.*", "draw", "shard", "shuffle_key")
    salt = F.pmod("shuffle_key", F.lit(files_per_shard))
    out.repartition("shard", salt).sortWithinPartitions("shard", "shuffle_key").write.partitionBy("shard").parquet(path)


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document what the mix takes of it, and the shard and the shuffle key of each of its draws."""
    taken, _ = mix(read(spark, sf_dir, "documents"))
    return taken.select("doc_id", "size", "source_size", "target", "taken", "shards", "shuffle_keys")

