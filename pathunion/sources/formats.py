"""Edge sources and sinks: text triples, CSV, JSON, and the partitioned catalog."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .staging import new_path

EDGE = "src long, label string, dst long"


def write_triples(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws(" ", F.concat(F.lit("<"), "src", F.lit(">")), F.concat(F.lit("<"), "label", F.lit(">")), F.concat(F.lit("<"), "dst", F.lit("> ."))).alias("value")).write.text(path)


def read_triples(spark: SparkSession, path: str) -> DataFrame:
    """Lines `<src> <label> <dst> .`; other lines give no row."""
    part = lambda i: F.regexp_extract("value", r"^<(\d+)> <([^>]+)> <(\d+)> \.$", i)
    return spark.read.text(path).where(part(2) != "").select(part(1).cast("long").alias("src"), part(2).alias("label"), part(3).cast("long").alias("dst"))


def read_edges(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    return spark.read.schema(EDGE).format(fmt).load(path)


def write_catalog(edges: DataFrame, path: str, files: int = 1) -> None:
    """A folder for each label, rows sorted by source; hot labels spread over `files` files."""
    spread = edges.repartition("label", F.pmod(F.xxhash64("src"), F.lit(files)))
    spread.sortWithinPartitions("label", "src", "dst").write.partitionBy("label").parquet(path)


def read_catalog(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).select("src", "label", "dst")


def bucketed(edges: DataFrame, table: str, by: str, buckets: int) -> DataFrame:
    """A copy bucketed and sorted by one end, so that joins on it move frontiers and not edges."""
    edges.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)
    return edges.sparkSession.table(table)


def triples_roundtrip(edges: DataFrame) -> DataFrame:
    path = new_path(edges.sparkSession, "triples")
    write_triples(edges, path)
    return read_triples(edges.sparkSession, path)


def csv_json_roundtrip(edges: DataFrame) -> DataFrame:
    spark, out = edges.sparkSession, None
    for fmt in ("csv", "json"):
        path = new_path(spark, fmt)
        edges.select("src", "label", "dst").write.format(fmt).save(path)
        got = read_edges(spark, path, fmt).select(F.lit(fmt).alias("fmt"), "src", "label", "dst")
        out = got if out is None else out.unionAll(got)
    return out


def sink_roundtrip(edges: DataFrame) -> DataFrame:
    path = new_path(edges.sparkSession, "catalog")
    write_catalog(edges, path)
    return read_catalog(edges.sparkSession, path)
