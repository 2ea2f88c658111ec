"""Shared pieces of the training-data operators: staging, let-bindings, word rules, components."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: One word, and the white space between words (the same six characters in Java, RE2 and bytes.split).
WORD = r"[^\x20\x09-\x0D]+"
SPACE = r"[\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or a fresh one where it is unset (tests)."""
    sc = spark.sparkContext
    path = sc.getConf().get("spark.checkpoint.dir")
    if path:
        return path.rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = getattr(sc, "_pathunion_shared", None)
    if own is None:
        own = tempfile.mkdtemp(prefix="pathunion-")
        sc._pathunion_shared = own
        atexit.register(shutil.rmtree, own, True)
    return f"file://{own}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """Writes a table to the shared folder and reads it back: lineage ends there, lost executors lose nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def unstage(df: DataFrame) -> None:
    """Deletes a staged table that nothing reads any more."""
    path = getattr(df, "_staged_path", None)
    if path is None:
        return
    jvm = df.sparkSession.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluates value once per row and hands it to body; projections can be merged, a lambda's argument can't."""
    return F.element_at(F.transform(F.array(value), body), 1)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def word_array(text: Column) -> Column:
    """The words of a text; an empty array for null or blank text."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def in_blocks(df: DataFrame, by: list[str], name: str) -> DataFrame:
    """df with a column _block, range partitioned by `by` and staged: rows in that order lie in blocks in that order.

    A group that holds a third of all rows spans many blocks, so a window over (group, block) is bounded by a
    partition, and one over a group's blocks by the number of partitions. Rows equal in all of `by` share a block.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return stage(df.repartitionByRange(parts, *[F.col(c) for c in by]).withColumn("_block", F.spark_partition_id()), name)


def join_unique(left: DataFrame, right: DataFrame, on: str, n: str, total: int, how: str = "inner", cells: int = 1000) -> DataFrame:
    """left joined with right on `on`, which is unique in right, where right's column n counts left's rows of that key.

    A key gets a salt for each 1 / cells of left's `total` rows that it holds: its row of right is repeated for each
    salt, its rows of left are dealt among them. Keys with several salts are fewer than `cells`, whatever the data, so
    their numbers of salts are broadcast, and right grows by less than `cells` rows. n does not come out.
    """
    salts = F.least(F.col(n), F.ceil(F.col(n) * F.lit(cells) / F.lit(max(1, total)))).cast("int")
    busy = right.where(salts > 1).select(on, salts.alias("_salts"))
    dealt = left.join(F.broadcast(busy), on, "left").withColumn("_salt", F.floor(F.rand(17) * F.coalesce("_salts", F.lit(1))).cast("int")).drop("_salts")
    return dealt.join(right.withColumn("_salt", F.explode(F.sequence(F.lit(0), salts - 1))).drop(n), [on, "_salt"], how).drop("_salt")


def free_name(name: str, columns: list[str]) -> str:
    """A column name like `name` that none of columns has."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of an undirected edge table (a, b), by alternating large and small stars.

    Returns (id, component) for every vertex that has an edge to another one; component is the smallest id
    reachable. Each round is two aggregations with map-side combine and two equi-joins that adaptive execution can
    split, so a hub vertex meets no single task; the table of a round is staged. Self links, repeated and null rows
    change nothing. A chain of length n needs O(log n) rounds; running out of rounds raises.
    """
    ends = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    now = stage(ends.where("u is not null and v is not null and u != v").distinct(), "cc")
    mark = None
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = stage(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct(), "cc")
        row = after.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        unstage(now)
        now = after
        if mark == (row.n, row.h):
            return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(
                now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
            )
        mark = (row.n, row.h)
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
