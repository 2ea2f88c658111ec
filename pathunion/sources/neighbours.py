"""The row before or after in an ordered group, for groups of any size: blocks of a range partition, then their edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .staging import stage


def neighbours(rows: DataFrame, group: str, order: list[str], value: str, ahead: bool = True) -> DataFrame:
    """(value, other): of each row that has a next row (or one before) in its group, both values.

    A window holds a block of a group, which a range partition bounds, or one row for each block of a group.
    """
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    blocks = stage(rows.repartitionByRange(parts, group, *order).withColumn("_block", F.spark_partition_id()), "ordered")
    step, edge = (F.lead, F.min) if ahead else (F.lag, F.max)
    here = Window.partitionBy(group, "_block").orderBy(*order)
    ends = blocks.groupBy(group, "_block").agg(edge(F.struct(*order, F.col(value).alias("_v")))["_v"].alias("_end"))
    carried = step("_end").over(Window.partitionBy(group).orderBy("_block"))
    ends = ends.select(F.struct(group, "_block").alias("_b"), carried.alias("_carry"))
    got = blocks.withColumn("_other", step(value).over(here)).withColumn("_b", F.struct(group, "_block")).join(ends, "_b")
    return got.select(F.col(value).alias("value"), F.coalesce("_other", "_carry").alias("other")).where("other is not null")
