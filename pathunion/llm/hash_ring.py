"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

Every shard owns `vnodes` points of the ring; a row starts at the first point clockwise of its own hash. When the shard
of that point is full, the rows beyond its capacity go on clockwise to the next point of a shard with room. Only counts
travel to the driver, one number for each point (shards x vnodes, a parameter, whatever the number of rows): the walk
of the overflow is settled on counts, and each row then finds its shard from its rank in its arc.

Scale. Ranks come from blocks of a range partition by (arc, hash, key, crc, size and a random tie-breaker), so an arc, a
key or rows that are equal in everything, should they be a third of the table, spread over tasks.

Law `rows`: capacities add up to the rows, floor or ceiling of rows / shards each, so all shards end exactly full and
counts differ by one at most. With slack > 0 capacities are (1 + slack) x the mean, which moves fewer rows when a shard
is added; with slack 0 the balance is exact and nothing is promised about movement.

Defined results: a null text has no bytes (size 1, crc 0); equal texts and equal keys are rows like any others (a null
key hashes as null); rows equal in key, crc and size are interchangeable, else reruns agree; very long texts count by
their bytes; an empty table gives an empty one; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import bisect
import hashlib

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import in_blocks, read, stage

_SPAN = 1 << 32


def ring_points(shards: int, vnodes: int) -> list[tuple[int, int]]:
    """(position, shard) in clockwise order; a shard's points do not depend on how many other shards there are."""
    at = lambda s, v: int.from_bytes(hashlib.blake2b(f"{s}/{v}".encode(), digest_size=4).digest(), "big")
    return sorted((at(s, v), s) for s in range(shards) for v in range(vnodes))


def capacities(rows: int, shards: int, slack: float = 0.0) -> list[int]:
    if slack > 0:
        return [-(-int(rows * (1 + slack)) // shards) + 1] * shards
    return [rows // shards + (s < rows % shards) for s in range(shards)]


def settle(arcs: list[tuple[int, int]], points: list[tuple[int, int]], room: list[int]) -> list[tuple[int, int, int, int, int]]:
    """Walks the counts round the ring. arcs: (index of its point, rows). Returns (arc, first rank, rows, shard, first slot).

    Arcs settle in ring order, first all rows at the shard they hash to, as far as it has room, then the overflow of
    each arc clockwise; every step either empties an arc's rest or fills a shard.
    """
    room, used, out, rest = list(room), [0] * len(room), [], []

    def give(arc: int, rank: int, n: int, shard: int) -> int:
        k = min(n, room[shard])
        if k:
            out.append((arc, rank, k, shard, used[shard]))
            used[shard] += k
            room[shard] -= k
        return k

    for arc, n in sorted(arcs):
        k = give(arc, 0, n, points[arc][1])
        if k < n:
            rest.append((arc, k, n - k))
    for arc, rank, n in rest:
        i = arc
        while n:
            i = (i + 1) % len(points)
            k = give(arc, rank, n, points[i][1])
            rank, n = rank + k, n - k
    return out


def _with_arc(rows: DataFrame, points: list[tuple[int, int]], grid: int = 1 << 12) -> DataFrame:
    """rows (with _h) and _arc, the index of the first point at or after the hash's place; past the last point, 0.

    The ring is cut into a grid whose cells know how many points come before them and the points inside: a table of
    fixed size, so its broadcast is bounded by the parameters.
    """
    width = _SPAN // grid
    inside: list[list[int]] = [[] for _ in range(grid)]
    for p, _ in points:
        inside[p // width].append(p)
    before, cells = 0, []
    for i, at in enumerate(inside):
        cells.append((i, before, at))
        before += len(at)
    table = rows.sparkSession.createDataFrame(cells, "_cell long, _before int, _inside array<long>")
    place = F.shiftrightunsigned("_h", 32)
    got = rows.withColumn("_at", place).withColumn("_cell", F.shiftright("_at", (width - 1).bit_length())).join(F.broadcast(table), "_cell")
    passed = F.col("_before") + F.size(F.filter("_inside", lambda p: p < F.col("_at")))
    return got.withColumn("_arc", F.pmod(passed, F.lit(len(points)))).drop("_cell", "_before", "_inside", "_at")


def shard_rows(docs: DataFrame, key: str, text: str, shards: int = 16, vnodes: int = 128, slack: float = 0.0) -> DataFrame:
    """(key, size, text_crc32, shard, slot) for every row of docs."""
    bytes_ = F.coalesce(F.encode(F.col(text), "UTF-8"), F.lit(b""))
    rows = docs.select(F.col(key).alias("_key"), (F.octet_length(bytes_) + 1).cast("long").alias("size"), F.crc32(bytes_).alias("text_crc32"))
    rows = rows.withColumn("_h", F.xxhash64(F.lit("ring"), F.col("_key")))
    points = ring_points(shards, vnodes)
    order = ["_arc", "_h", "_key", "text_crc32", "size", "_tie"]
    rows = in_blocks(stage(_with_arc(rows, points).withColumn("_tie", F.rand(11)), "ring"), order, "arcs")
    cells = rows.groupBy("_arc", "_block").agg(F.count("*").alias("n"))
    per_arc = [(r["_arc"], r["n"]) for r in cells.groupBy("_arc").agg(F.sum("n").alias("n")).collect()]
    moves = settle(per_arc, points, capacities(sum(n for _, n in per_arc), shards, slack))
    by_arc: dict[int, list] = {}
    for arc, rank, n, shard, slot in moves:
        by_arc.setdefault(arc, []).append((rank, n, shard, slot))
    plan = docs.sparkSession.createDataFrame(list(by_arc.items()), "_arc int, _moves array<struct<rank: long, n: long, shard: int, slot: long>>")
    so_far = Window.partitionBy("_arc").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    first = cells.withColumn("_first", F.coalesce(F.sum("n").over(so_far), F.lit(0))).drop("n")
    inside = F.row_number().over(Window.partitionBy("_arc", "_block").orderBy(*order[1:])) - 1
    ranked = rows.withColumn("_in", inside).join(first, ["_arc", "_block"]).withColumn("_rank", F.col("_first") + F.col("_in"))
    hit = F.filter("_moves", lambda m: (F.col("_rank") >= m["rank"]) & (F.col("_rank") < m["rank"] + m["n"]))
    # one row for each point that has rows, and in all of them at most one move for each arc and each shard that fills
    placed = ranked.join(F.broadcast(plan), "_arc").withColumn("_m", F.element_at(hit, 1))
    slot = F.col("_m.slot") + F.col("_rank") - F.col("_m.rank")
    return placed.select(F.col("_key").alias(key), "size", "text_crc32", F.col("_m.shard").alias("shard"), slot.alias("slot"))


def op6_hash_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shard_rows(read(spark, sf_dir, "documents"), "doc_id", "text")
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
