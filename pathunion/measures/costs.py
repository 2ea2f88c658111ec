"""Cost tables, ratios, estimate errors, answer differences."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathunion.operators.union import UnionResult

TABLE = "query string, graph_walks long, view_reads long, shared_walks long, isolated_walks long, difference long"


def cost_rows(isolated: UnionResult, shared: UnionResult, names: list[str]) -> list[tuple]:
    """Per query, for the common parts, and in all: edges walked and view pairs read, which are walks over the view.

    shared_walks is their sum, isolated_walks the walks of the query's own plan, the difference isolated minus shared.
    """
    rows = []
    for n in names:
        graph, reads, alone = shared.per_query.of_query(n, 3), shared.per_query.of_query(n, 4), isolated.per_query.of_query(n, 3) + isolated.per_query.of_query(n, 4)
        rows.append((n, graph, reads, graph + reads, alone, alone - graph - reads))
    graph, reads = sum(r[3] for r in shared.view_ledger), sum(r[4] for r in shared.view_ledger)
    rows.append(("shared", graph, reads, graph + reads, None, -graph - reads))
    total = [sum(r[k] or 0 for r in rows) for k in range(1, 5)]
    rows.append(("total", *total, total[3] - total[2]))
    return rows


def cost_table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, TABLE)


def ratios(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """Extra work of isolated relative to shared, and what sharing saves relative to isolated, view reads included."""
    _, _, _, shared, isolated, diff = rows[-1]
    return spark.createDataFrame([(shared, isolated, round(diff / shared, 6), round(diff / isolated, 6))], "shared_walks long, isolated_walks long, extra_over_shared double, saving_over_isolated double")


def q_error(estimate: float, actual: float) -> float:
    return max((estimate + 1) / (actual + 1), (actual + 1) / (estimate + 1))


def answer_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one side alone; none where the answers are equal."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def rank_correlation(xs: list[float], ys: list[float]) -> float:
    def ranks(v: list[float]) -> list[float]:
        order = sorted(range(len(v)), key=lambda i: v[i])
        out = [0.0] * len(v)
        for r, i in enumerate(order):
            out[i] = float(r)
        return out

    a, b = ranks(xs), ranks(ys)
    n = len(a)
    return 1 - 6 * sum((x - y) ** 2 for x, y in zip(a, b, strict=True)) / (n * (n * n - 1)) if n > 1 else 1.0
