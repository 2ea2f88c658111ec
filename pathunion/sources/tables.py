"""Typed scans of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def folder_version(spark: SparkSession, sf_dir: str) -> tuple:
    """Names, lengths and times of what lies in a folder: changes when its tables are written again."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(sf_dir)
    found = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(path)
    return tuple(sorted((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in found))
