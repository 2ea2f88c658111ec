"""Packed node ids: kind * 10^15 + key, plain arithmetic in every engine.

Two kinds need more room than that. Turns are the last kind and take all that is above: 10^9 turns for each of 8 * 10^9
conversations. Paths are known by 60 bits of a hash and take the negative numbers.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

UNIT = 10**15
#: Turns of a conversation that node ids have room for.
TURNS = 10**9
#: The kinds of nodes.
KINDS = {
    "region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "district": 7, "event": 8,
    "document": 9, "vector": 10, "page": 11, "path": -1, "turn": 1000, "item": 14, "brand": 15, "user": 16,
}


def node(kind: str, key: int) -> int:
    return KINDS[kind] * UNIT + key


def node_id(kind: str, key: Column) -> Column:
    return F.lit(KINDS[kind] * UNIT) + key.cast("long")


def decode_node(c: Column) -> Column:
    """(kind, key) of a node."""
    kind = F.when(c < 0, F.lit(KINDS["path"]).cast("long")).otherwise(F.least((c - F.pmod(c, F.lit(UNIT))) / F.lit(UNIT), F.lit(KINDS["turn"])).cast("long"))
    return F.struct(kind.cast("int").alias("kind"), F.when(c < 0, -1 - c).otherwise(c - kind * F.lit(UNIT)).alias("key"))


def is_kind(c: Column, kind: str) -> Column:
    if kind in ("path", "turn"):
        return c < 0 if kind == "path" else c >= KINDS["turn"] * UNIT
    return c.between(KINDS[kind] * UNIT, (KINDS[kind] + 1) * UNIT - 1)
