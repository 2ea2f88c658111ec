"""The corpus pipeline: quality rules, line dedup, near-dedup, mixing, packing; each stage reads what the last wrote."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.llm.common import read, shared_dir
from pathunion.llm.line_dedup import drop_boilerplate
from pathunion.llm.mixing import mixed_documents
from pathunion.llm.packing import pack
from pathunion.llm.quality_rules import apply_quality
from pathunion.llm.set_sketch import drop_near_duplicates


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or the learned list reject go."""
    return apply_quality(docs, read(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that many documents of one source hold go; the source stands for the host."""
    out = drop_boilerplate(docs, "source", "text", ratio=0.08, min_pages=5)
    return out.withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: five-word shingles, similarity 0.8."""
    return drop_near_duplicates(docs, k=5, percent=80)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it, in the shuffled order of its draws."""
    return mixed_documents(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 2,048 tokens; a small memo, as earlier stages have filled the executors' heaps."""
    return pack(docs, memo=100_000)


STAGES = [("quality", quality), ("lines", lines), ("near_dedup", near_dedup), ("mixing", mixing), ("packing", packing)]

#: Learned rules, sketches, draws and tokens can't be written in SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
