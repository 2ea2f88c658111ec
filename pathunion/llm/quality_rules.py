"""Quality rules as a learned decision list, all of it DataFrame expressions on the main path.

Statistics of a text are array expressions inside one row, so nothing is exploded or shuffled. A list of threshold
conjunctions is learned by sequential covering from a bounded, hash-ordered sample of labelled rows (`max_rows`), and
becomes one ordered CASE expression.

Defined results: null text counts as the empty text (no words, so the base rules reject it); very long texts are
handled whole; a document with several labels counts once per label; without labelled rows of both classes the list is
empty and the base rules decide alone; columns of the input beyond the key and the text are ignored by the statistics
and kept by `apply_quality`, whatever their names.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, let, read, stage, word_array

SYMBOLS = "#*$%&|<>"
#: What a learned condition may test; the names of columns made by `statistics`.
FEATURES = ("n_words", "mean_word", "symbol_share", "dup_line_share", "repeat_share", "distinct_share", "letter_share")


def _repeat_words(words: Column, k: int = 5) -> Column:
    """How many words lie in k-word windows that the text holds at least twice (the first of them included).

    Windows are compared by a 64-bit hash of their words. One sort brings equal windows together; positions of those
    with an equal neighbour are sorted again, and each adds what it covers up to the next one: O(n log n) in a row.
    """

    def covered(grams: Column) -> Column:
        def marked(s: Column) -> Column:
            near = lambda j: F.get(s, j)["h"]  # noqa: E731  null outside the array
            hits = F.filter(s, lambda e, j: F.coalesce(near(j - 1) == e["h"], F.lit(False)) | F.coalesce(near(j + 1) == e["h"], F.lit(False)))
            return let(
                F.sort_array(F.transform(hits, lambda e: e["i"])),
                lambda p: F.aggregate(
                    F.transform(p, lambda x, j: F.least(F.lit(k), F.coalesce(F.get(p, j + 1) - x, F.lit(k)))), F.lit(0), lambda a, x: a + x
                ),
            )

        sorted_grams = F.sort_array(F.transform(grams, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(grams)) == F.size(grams), F.lit(0)).otherwise(let(sorted_grams, marked))

    grams = F.transform(F.sequence(F.lit(0), F.size(words) - k), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(k)]))
    return F.when(F.size(words) <= k, F.lit(0)).otherwise(let(grams, covered))


def _per_text(text: Column) -> Column:
    def lines(t: Column) -> Column:
        return let(F.filter(F.split(t, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")), lambda a: F.size(a) - F.size(F.array_distinct(a)))

    def of(words: Column) -> Column:
        return F.struct(
            F.size(words).cast("long").alias("n_words"),
            _repeat_words(words).cast("long").alias("n_repeat_words"),
            F.size(F.array_distinct(words)).cast("long").alias("n_distinct"),
        )

    t = F.coalesce(text, F.lit(""))
    return F.struct(
        let(word_array(t), of).alias("w"),
        F.length(F.regexp_replace(t, SPACE, "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        F.length(F.regexp_replace(t, r"[^\p{L}]+", "")).cast("long").alias("n_letters"),
        lines(t).cast("long").alias("n_dup_lines"),
        F.size(F.split(t, "\n")).cast("long").alias("n_lines"),
    )


COUNTS = ("s.w.n_words", "s.word_chars", "s.n_symbols", "s.n_dup_lines", "s.w.n_repeat_words", "s.w.n_distinct", "s.n_letters", "s.n_lines")


def with_shares(counts: DataFrame) -> DataFrame:
    share = lambda a, b: (F.col(a) / F.greatest(F.col(b), F.lit(1))).cast("double")
    return counts.withColumns(
        {
            "base_failed": (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")),
            "mean_word": share("word_chars", "n_words"),
            "symbol_share": share("n_symbols", "word_chars"),
            "dup_line_share": share("n_dup_lines", "n_lines"),
            "repeat_share": share("n_repeat_words", "n_words"),
            "distinct_share": share("n_distinct", "n_words"),
            "letter_share": share("n_letters", "word_chars"),
        }
    )


def statistics(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Key, the counts of the contract, base_failed, and the shares that learned conditions test."""
    return with_shares(docs.select(F.col(key), _per_text(F.col(text)).alias("s")).select(key, *COUNTS))


@dataclass(frozen=True)
class Condition:
    feature: str
    op: str  # "<=" or ">"
    cut: float

    def holds(self, row: dict) -> bool:
        return row[self.feature] <= self.cut if self.op == "<=" else row[self.feature] > self.cut

    def column(self) -> Column:
        c = F.col(self.feature).cast("double")
        return c <= F.lit(self.cut) if self.op == "<=" else c > F.lit(self.cut)


@dataclass(frozen=True)
class Rule:
    """A conjunction that rejects; the list's default keeps."""

    conditions: tuple[Condition, ...]
    precision: float

    def holds(self, row: dict) -> bool:
        return all(c.holds(row) for c in self.conditions)

    def column(self) -> Column:
        out = F.lit(True)
        for c in self.conditions:
            out = out & c.column()
        return out

    def __str__(self) -> str:
        return " and ".join(f"{c.feature} {c.op} {c.cut:.4g}" for c in self.conditions)


def _best_condition(bad: list[dict], good: list[dict], bins: int) -> Condition | None:
    """The threshold with the largest information gain for the rows that a rule still covers."""
    p0, n0 = len(bad), len(good)
    base, best, found = math.log2(p0 / (p0 + n0)), 1e-9, None
    for f in FEATURES:
        values = sorted({r[f] for r in bad} | {r[f] for r in good})
        at_ = [int(i * (len(values) - 1) / bins) for i in range(bins)] if len(values) > bins else range(len(values) - 1)
        cuts = [(values[i] + values[i + 1]) / 2 for i in at_]  # halfway between neighbours: neither class lies on a cut
        xs = sorted([(r[f], 1) for r in bad] + [(r[f], 0) for r in good])
        at = p = n = 0
        for cut in dict.fromkeys(cuts):
            while at < len(xs) and xs[at][0] <= cut:
                p, n, at = p + xs[at][1], n + 1 - xs[at][1], at + 1
            for op, pp, nn in (("<=", p, n), (">", p0 - p, n0 - n)):
                if pp and (gain := pp * (math.log2(pp / (pp + nn)) - base)) > best:
                    best, found = gain, Condition(f, op, float(cut))
    return found


def fit_rules(rows: list[dict], max_rules: int = 8, max_conditions: int = 4, min_precision: float = 0.9, bins: int = 64) -> list[Rule]:
    """Sequential covering: grow on two thirds, prune on the rest, keep rules that reject few good rows.

    rows carry the features and `bad` (boolean). Ties keep the first feature and the lowest cut, so equal samples give
    equal lists. An empty sample or one class alone gives no rule.
    """
    rows = list(rows)
    rules: list[Rule] = []
    while len(rules) < max_rules:
        grow, prune = [r for i, r in enumerate(rows) if i % 3], [r for i, r in enumerate(rows) if not i % 3]
        bad, good = [r for r in grow if r["bad"]], [r for r in grow if not r["bad"]]
        if len(bad) < 2 or not good:
            break
        found: list[Condition] = []
        b, g = bad, good
        while g and len(found) < max_conditions and (c := _best_condition(b, g, bins)):
            found.append(c)
            b, g = [r for r in b if c.holds(r)], [r for r in g if c.holds(r)]
        if not found:
            break

        def worth(k: int, at: list[dict] = prune, cs: list[Condition] = found) -> float:
            hit = [r["bad"] for r in at if all(c.holds(r) for c in cs[:k])]
            return (2 * sum(hit) - len(hit)) / len(hit) if hit else -1.0

        keep = max(range(1, len(found) + 1), key=lambda k: (worth(k), -k))
        rule = tuple(found[:keep])
        hit = [r["bad"] for r in rows if all(c.holds(r) for c in rule)]
        if not hit or sum(hit) / len(hit) < min_precision or sum(hit) < 2:
            break
        rules.append(Rule(rule, sum(hit) / len(hit)))
        rows = [r for r in rows if not all(c.holds(r) for c in rule)]
    return rules


def rejects(rules: list[Rule]) -> Column:
    """The ordered list as one CASE: the first rule that holds rejects, the default keeps."""
    out = None
    for r in rules:
        out = F.when(r.column(), F.lit(True)) if out is None else out.when(r.column(), F.lit(True))
    return F.lit(False) if out is None else F.coalesce(out.otherwise(F.lit(False)), F.lit(False))


def learn(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", max_rows: int = 6000) -> list[Rule]:
    """Fits the list on at most max_rows labelled rows, the first by a hash of the key; labels: key, quality 0/1."""
    chosen = (
        labels.where("quality in (0, 1)").select(F.col(key).alias("key"), (F.col("quality") == 0).alias("bad"))
        .orderBy(F.xxhash64("key"), "key", "bad").limit(max_rows)
    )
    # staged before anything is computed: the filter would move beneath the join, onto every text of docs
    texts = docs.select(F.col(key).alias("k"), F.col(text).alias("t"))
    sample = stage(texts.join(F.broadcast(chosen), F.col("k") == F.col("key")).select("key", "bad", "t"), "labelled")
    counted = with_shares(sample.select("key", "bad", _per_text(F.col("t")).alias("s")).select("key", "bad", *COUNTS))
    got = counted.where("not base_failed").select("key", "bad", *FEATURES)
    rows = [r.asDict() for r in got.collect()]
    return fit_rules(sorted(rows, key=lambda r: (str(r["key"]), r["bad"])))


def judge(docs: DataFrame, rules: list[Rule], key: str = "doc_id", text: str = "text") -> DataFrame:
    """Statistics of every document with base_failed and kept."""
    return statistics(docs, key, text).withColumn("kept", ~F.col("base_failed") & ~rejects(rules))


def apply_quality(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents that the base rules and the learned list keep, all their columns; one narrow pass, no join."""
    rules, cols = learn(docs, labels, key, text), docs.columns
    packed = docs.select(F.struct(*[docs[c] for c in cols]).alias("_row"), _per_text(F.col(text)).alias("s"))
    return with_shares(packed.select("_row", *COUNTS)).where(~F.col("base_failed") & ~rejects(rules)).select("_row.*")


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    rules = learn(docs, read(spark, sf_dir, "labels"))
    return judge(docs, rules).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
