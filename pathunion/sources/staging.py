"""Tables staged in the folder that all executors share, so that lineage ends and lost executors lose nothing."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    sc = spark.sparkContext
    path = sc.getConf().get("spark.checkpoint.dir")
    if path:
        return path.rstrip("/")
    if not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = getattr(sc, "_pathunion_stage", None)
    if own is None:
        own = sc._pathunion_stage = tempfile.mkdtemp(prefix="pathunion-")
        atexit.register(shutil.rmtree, own, True)
    return f"file://{own}"


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def _delete(spark: SparkSession, at: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


class Buckets:
    """A table bucketed by some columns in the shared folder, filled round by round (column round).

    Joins and groups on those columns need no exchange of it; a round is a folder of its own.
    """

    def __init__(self, spark: SparkSession, name: str, by: list[str]):
        self.spark, self.by, self.path = spark, by, new_path(spark, name)
        self.table = f"pathunion_{name}_{uuid.uuid4().hex}"
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def add(self, df: DataFrame, k: int) -> None:
        rows = df.withColumn("round", F.lit(k))
        rows.write.mode("append").partitionBy("round").bucketBy(self.buckets, *self.by).option("path", self.path).saveAsTable(self.table)

    def rows(self, k: int | None = None) -> DataFrame:
        got = self.spark.table(self.table)
        return (got if k is None else got.where(F.col("round") == k)).drop("round")

    def drop(self) -> None:
        """Forgets the table and deletes its files; nothing may read it any more."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")
        _delete(self.spark, self.path)


def stage(df: DataFrame, name: str) -> DataFrame:
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def unstage(df: DataFrame) -> None:
    """Deletes a staged table that nothing reads any more."""
    _delete(df.sparkSession, df.staged_at)
