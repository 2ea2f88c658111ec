"""Transitive closure of node pairs: appending, prepending, squaring; and a bounded recursive SQL form."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.lang.ast import Repeat, Step
from pathunion.plans.ir import Seed, chain, piece
from pathunion.sources.staging import stage

from .frontier import FrontierResult, run_frontiers


def closure_run(pairs: DataFrame, direction: str = "append") -> FrontierResult:
    plan = chain("closure", Seed("all"), [piece(Repeat(Step("view:base"), "+"), direction)])
    empty = pairs.sparkSession.createDataFrame([], "src long, label string, dst long")
    return run_frontiers(pairs.sparkSession, [plan], empty, views={"base": pairs})


def closure(pairs: DataFrame, direction: str = "append") -> DataFrame:
    return closure_run(pairs, direction).of("closure")


def closure_onto(pairs: DataFrame, right: DataFrame, zero: bool) -> DataFrame:
    """Paths of pairs, one at least or with zero none too, followed by a pair of right; the closure itself is not built."""
    plan = chain("closure", Seed("view", "right"), [piece(Repeat(Step("view:base"), "*" if zero else "+"), "prepend")])
    empty = pairs.sparkSession.createDataFrame([], "src long, label string, dst long")
    return run_frontiers(pairs.sparkSession, [plan], empty, views={"base": pairs, "right": right.select("src", "dst").distinct()}).of("closure")


def closure_squaring(pairs: DataFrame, max_rounds: int = 64) -> DataFrame:
    """log2 of the longest path in rounds: pairs found meet pairs found."""
    now = stage(pairs.select("src", "dst").distinct(), "square")
    n = now.count()
    for _ in range(max_rounds):
        b = now.select(F.col("src").alias("mid"), F.col("dst").alias("end"))
        twice = now.join(b, F.col("dst") == F.col("mid")).select("src", F.col("end").alias("dst"))
        now = stage(now.unionByName(twice).distinct(), "square")
        m = now.count()
        if m == n:
            return now
        n = m
    raise RuntimeError("the closure did not settle")


def closure_cte(spark: SparkSession, pairs: DataFrame, max_depth: int = 20) -> DataFrame:
    """For labels without cycles: Spark's recursion keeps repeated rows. A path longer than max_depth raises, as a cycle does."""
    reach = spark.sql(
        """WITH RECURSIVE reach(src, dst, depth) AS (
             SELECT src, dst, 1 FROM {pairs}
             UNION ALL SELECT r.src, p.dst, r.depth + 1 FROM reach r JOIN {pairs} p ON p.src = r.dst WHERE r.depth < {depth})
           SELECT DISTINCT src, dst, depth FROM reach""",
        pairs=pairs, depth=max_depth,
    )
    reach = stage(reach, "reach")
    if not reach.where(F.col("depth") == max_depth).join(pairs.select(F.col("src").alias("dst")), "dst", "left_semi").isEmpty():
        raise RuntimeError(f"paths go on beyond {max_depth} edges: raise max_depth, or use a closure that ends on cycles")
    return reach.select("src", "dst").distinct()
