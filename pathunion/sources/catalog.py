"""The edge catalog: edges (src, label, dst) of chosen labels, each label built once and staged as its own partition."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathunion.functions.nodes import node, node_id
from pathunion.stats.ngrams import LabelStats

from .neighbours import neighbours
from .staging import stage
from .tables import folder_version, read_table
from .vocabulary import RULES, spark_rule

_EMPTY = "src long, label string, dst long"
#: Labels that are built side by side.
BUILDS = 4


class EdgeCatalog:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir
        self._held: dict[str, DataFrame] = {}
        self._stats: dict[tuple[str, ...], LabelStats] = {}

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> EdgeCatalog:
        """One catalog for each session and folder, a new one where the folder's tables have changed."""
        held = spark.sparkContext.__dict__.setdefault("_pathunion_catalogs", {})
        version = folder_version(spark, sf_dir)
        if held.get(sf_dir, (None, None))[0] != version:
            held[sf_dir] = (version, cls(spark, sf_dir))
        return held[sf_dir][1]

    def stats(self, labels: Iterable[str]) -> LabelStats:
        """Label statistics, collected once for a set of labels."""
        key = tuple(sorted(set(labels)))
        if key not in self._stats:
            self._stats[key] = LabelStats.collect(self.edges(key))
        return self._stats[key]

    @property
    def alphabet(self) -> tuple[str, ...]:
        return tuple(sorted([*RULES, "near"]))

    def build(self, label: str) -> DataFrame:
        if label == "near":
            return near_edges(read_table(self.spark, self.sf_dir, "embeddings"))
        if label == "prevBuyer":  # whom one follows: nextBuyer, read from its other end
            return self.label("nextBuyer").select(F.col("dst").alias("src"), F.lit(label).alias("label"), F.col("src").alias("dst"))
        if label in ORDERED:
            return ordered_edges(label, lambda t: read_table(self.spark, self.sf_dir, t))
        sql, tables = spark_rule(label)
        df = self.spark.sql(sql, **{t: read_table(self.spark, self.sf_dir, t) for t in tables})
        return df.select(F.col("src").cast("long").alias("src"), F.lit(label).alias("label"), F.col("dst").cast("long").alias("dst"))

    def label(self, label: str) -> DataFrame:
        if label not in self._held:
            known = label in RULES or label == "near"
            self._held[label] = stage(self.build(label), f"edges-{label}") if known else self.spark.createDataFrame([], _EMPTY)
        return self._held[label]

    def edges(self, labels: Iterable[str]) -> DataFrame:
        """Edges of these labels, built some at a time; a label that nothing defines has none."""
        labels, out = set(labels), None
        with ThreadPoolExecutor(BUILDS) as pool:
            list(pool.map(self.label, sorted((labels - {"prevBuyer"} | ({"nextBuyer"} if "prevBuyer" in labels else set())) - set(self._held))))
        for name in sorted(labels):
            out = self.label(name) if out is None else out.unionAll(self.label(name))
        return self.spark.createDataFrame([], _EMPTY) if out is None else out

    def resolve(self, name: str) -> int | None:
        """Node of a nation or region by name, or of a brand."""
        if name.startswith("Brand#"):
            return node("brand", int(name[6:]))
        for table, kind, key, col in (("nation", "nation", "n_nationkey", "n_name"), ("region", "region", "r_regionkey", "r_name")):
            row = read_table(self.spark, self.sf_dir, table).where(F.col(col) == name).select(key).orderBy(key).first()
            if row:
                return node(kind, row[0])
        return None


#: Labels that lead to the next or the last row of an ordered group: their groups (a day, a nation) can be of any size.
ORDERED = ("coUrgent", "nextBuyer", "prevBuyer", "richer", "poorer", "segLeader")


def ordered_edges(label: str, table: Callable[[str], DataFrame]) -> DataFrame:
    """The rules of these labels without a window over a whole group."""
    if label == "segLeader":
        c = table("customer")
        first = F.min(F.struct((-F.col("c_acctbal")).alias("b"), F.col("c_custkey").alias("k")))["k"]
        top = c.groupBy("c_nationkey", "c_mktsegment").agg(first.alias("other"))
        at = F.struct("c_nationkey", "c_mktsegment").alias("_g")  # a null segment is one like any other
        got = c.select(at, F.col("c_custkey").alias("value")).join(top.select(at, "other"), "_g")
    elif label in ("richer", "poorer"):
        got = neighbours(table("customer").select("c_nationkey", "c_acctbal", "c_custkey"), "c_nationkey", ["c_acctbal", "c_custkey"], "c_custkey", label == "richer")
    else:
        o = table("orders")
        o = o.where("o_orderpriority = '1-URGENT'") if label == "coUrgent" else o
        o = o.select(F.col("o_orderdate").cast("date").alias("day"), "o_orderkey", "o_custkey")
        got = neighbours(o, "day", ["o_orderkey"], "o_custkey", label != "prevBuyer").distinct()
    got = got if label in ("richer", "poorer") else got.where("other != value")
    return got.select(node_id("customer", F.col("value")).alias("src"), F.lit(label).alias("label"), node_id("customer", F.col("other")).alias("dst"))


#: Vectors of a label that a task compares with as many others at once.
NEAR_BLOCK = 1024
#: Rows of a block that are summed at a time.
NEAR_STRIP = 16


def _first(cos: np.ndarray, k: int) -> np.ndarray:
    """Of each row the places of its k largest values, the first of equal ones first; those without a value come last."""
    if np.isinf(cos).any() or cos.shape[1] <= k:
        return np.argsort(np.where(np.isnan(cos), np.inf, -cos), axis=1, kind="stable")[:, :k]
    left, rows, out = np.where(np.isnan(cos), np.finfo(np.float64).min, cos), np.arange(len(cos)), np.empty((len(cos), k), np.int64)
    for i in range(k):
        out[:, i] = left.argmax(axis=1)
        left[rows, out[:, i]] = -np.inf
    return out


def _nearest(k: int) -> Callable[[pd.DataFrame], pd.DataFrame]:
    """The k nearest of each vector of two blocks of a label (left and not) among those of the other one, ties by id.

    Products are summed in the order of the components, so copies of a vector have the same cosine to the last bit.
    """

    def block(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("id", kind="stable")
        left, ids, size = rows["left"].to_numpy(), rows["id"].to_numpy(), rows["x"].map(len).to_numpy()
        alone = rows["p"].iat[0] == rows["q"].iat[0]  # a block and itself
        a = np.flatnonzero(left)
        b = a if alone else np.flatnonzero(~left)
        cos = np.full((len(a), len(b)), np.nan)  # vectors of different lengths, or with a null component, have none
        for n in np.unique(size):
            u, v = size[a] == n, size[b] == n
            x, y = (np.array([list(r) for r in rows["x"].iloc[i]], dtype=np.float64).reshape(len(i), n) for i in (a[u], b[v]))
            dot, xx, yy, columns = np.zeros((len(x), len(y))), np.zeros(len(x)), np.zeros(len(y)), np.ascontiguousarray(y.T)
            for j in range(n):
                xx += x[:, j] * x[:, j]
                yy += y[:, j] * y[:, j]
            for lo in range(0, len(x), NEAR_STRIP):  # so few rows that their sums stay near the processor
                part, one = dot[lo : lo + NEAR_STRIP], np.empty((len(dot[lo : lo + NEAR_STRIP]), len(y)))
                for j in range(n):
                    np.multiply(x[lo : lo + NEAR_STRIP, j, None], columns[j], out=one)
                    part += one
            with np.errstate(all="ignore"):
                cos[np.ix_(u, v)] = dot / np.sqrt(xx[:, None] * yy[None, :])
        parts = []
        for u, v, c in [(a, b, cos)] if alone else [(a, b, cos), (b, a, np.ascontiguousarray(cos.T))]:
            first = _first(c, k + 1)
            at, to = np.repeat(np.arange(len(u)), first.shape[1]), first.ravel()
            out = pd.DataFrame({"a": ids[u][at], "b": ids[v][to], "cos": c[at, to]})
            parts.append(out[out["a"] != out["b"]].groupby("a").head(k))
        return pd.concat(parts)

    return block


def near_edges(vectors: DataFrame, k: int = 3, size: int = NEAR_BLOCK) -> DataFrame:
    """The k nearest vectors of one label by cosine, ties by id: all pairs inside a label, block against block."""
    v = vectors.where("label is not null and embedding is not null").select(F.col("vec_id").alias("id"), "label", F.col("embedding").alias("x"))
    n = v.groupBy("label").agg(F.ceil(F.count("*") / F.lit(size)).cast("int").alias("n"))
    v = v.join(F.broadcast(n), "label").withColumn("own", F.pmod(F.xxhash64("id"), F.col("n")).cast("int"))
    v = v.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    p = F.least("own", "other")
    both = v.select("label", p.alias("p"), F.greatest("own", "other").alias("q"), (p == F.col("own")).alias("left"), "id", "x")
    best = both.groupBy("label", "p", "q").applyInPandas(_nearest(k), "a long, b long, cos double")
    top = best.withColumn("r", F.row_number().over(Window.partitionBy("a").orderBy(F.desc_nulls_last("cos"), "b"))).where(F.col("r") <= k)
    return top.select(node_id("vector", F.col("a")).alias("src"), F.lit("near").alias("label"), node_id("vector", F.col("b")).alias("dst"))
