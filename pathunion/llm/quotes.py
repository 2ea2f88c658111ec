"""Chat formatting by quotation linking.

A message's lines are parsed into passages by nested quote level; quoted passages are normalised (case, white space)
and hashed to 128 bits, and joined by hash to the first message of the conversation that wrote them. A message answers
the original of its outermost quote that matches an earlier message, or else the message before it. A conversation is
put out in reply order, the pre-order of its reply tree with answers in order of turn: a message's whole thread is
finished before the next answer to the same message begins.

Branches. Consecutive turns that answer one another make a branch; only a quote of an earlier turn starts a new one. In
pre-order a branch stands whole, followed by the branches that hang on it, those on its later turns first. So positions
need the tree of branches alone, a few rows for each quote: next siblings come from one ordered pass, the way out of
finished branches and the sums of sizes before each branch from pointer doubling, in rounds of the logarithm of the
branches of a conversation, none where nobody quotes.

Scale. Originals are one row per (conversation, hash) by a partially aggregated minimum, so a passage that thousands
wrote matches one row and no group is expanded. Order inside a conversation comes from blocks of a range partition and a
prefix over the blocks, so a conversation that holds a third of all rows is spread out, however its turns are numbered;
pointers are one to one, and hot passages, messages and branches are joined by a bounded broadcast.

Defined results: null text is an empty message; a null conversation is one of its own; a null turn answers nothing and
has no position; rows that repeat (conversation, turn) share links and position; a quote that no earlier message wrote
links nothing but is cut from the text all the same; a message of quotes alone has an empty text; very long messages are
parsed whole; extra columns are ignored, whatever their names; an empty table gives an empty one.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import in_blocks, join_unique, read, stage

_QUOTE = re.compile(r"^(?:[ \t]*>)+[ \t]?")
#: A line such as "On Monday, A wrote:" that introduces a quote.
_INTRO = re.compile(r"^\s*[^>\n]{0,120}\b(?:wrote|schrieb|escribió|a écrit)\s?:\s*$")


def normal(text: str) -> str:
    return " ".join(text.lower().split())


def digest(text: str) -> bytes:
    return xxhash.xxh3_128_digest(normal(text).encode("utf-8", "surrogatepass"))


def parse(text: str | None) -> tuple[str, list[tuple[int, str]]]:
    """(text without quotes and their introductions, [(level, passage)]); passages end where the level changes.

    A blank line at level 0 ends a passage too, so an original's paragraphs can be quoted one by one.
    """
    passages: list[tuple[int, list[str]]] = []
    lines = (text or "").split("\n")
    for i, line in enumerate(lines):
        m = _QUOTE.match(line)
        level, body = (m.group().count(">"), line[m.end() :]) if m else (0, line)
        if not level and _INTRO.match(line) and i + 1 < len(lines) and _QUOTE.match(lines[i + 1]):
            passages.append((-1, [line]))
        elif passages and passages[-1][0] == level and (level or body.strip() or not passages[-1][1][-1].strip()):
            passages[-1][1].append(body)
        elif passages and passages[-1][0] == level and body.strip() == "":
            passages[-1][1].append(body)
        else:
            passages.append((level, [body]))
    own = "\n".join("\n".join(b) for lv, b in passages if lv == 0).strip()
    return own, [(lv, "\n".join(b)) for lv, b in passages if lv >= 0 and normal("\n".join(b))]


def own_passages(own: str, passages: list[tuple[int, str]]) -> set[bytes]:
    """Hashes under which a message can be quoted: the whole of it, its parts between quotes, its paragraphs."""
    parts = [own] + [p for lv, p in passages if lv == 0]
    parts += [q for p in list(parts) for q in re.split(r"\n[ \t]*\n", p)] + [q for p in list(parts) for q in p.split("\n")]
    return {digest(p) for p in parts if normal(p)}


def _parse_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        own_text, own, quoted = [], [], []
        for t in batch.column(3).to_pylist():
            o, ps = parse(t)
            own_text.append(o)
            own.append(sorted(own_passages(o, ps)))
            quoted.append([{"level": lv, "h": digest(p)} for lv, p in ps if lv > 0])
        cols = [*batch.columns[:3], pa.array(own_text, pa.string()), pa.array(own, pa.list_(pa.binary()))]
        kind = pa.list_(pa.struct([("level", pa.int32()), ("h", pa.binary())]))
        yield pa.RecordBatch.from_arrays([*cols, pa.array(quoted, kind)], ["conv", "turn", "role", "text", "own", "quoted"])


def _at(conv: str, turn: str | Column) -> Column:
    """A join key that holds a null conversation too."""
    return F.struct(F.col(conv).alias("c"), (F.col(turn) if isinstance(turn, str) else turn).alias("x"))


def _hot_join(left: DataFrame, right: DataFrame) -> DataFrame:
    """left joined with right on _k, unique in right; right is cut to the keys of left, hot keys are broadcast."""
    n = stage(left.groupBy("_k").agg(F.count("*").alias("_n")), "keys")
    total = n.agg(F.sum("_n")).first()[0] or 0
    return join_unique(left, stage(right.join(n, "_k"), "asked"), "_k", "_n", total)


def _previous(blocks: DataFrame, group: list[str], order: list[str], value: str, name: str) -> DataFrame:
    """blocks with the value of the row before in the group's order, across blocks too; null for the first."""
    here = Window.partitionBy(*group, "_block").orderBy(*order)
    ends = blocks.groupBy(*group, "_block").agg(F.max(F.struct(*order, F.col(value).alias("v")))["v"].alias("end"))
    ends = ends.select(F.struct(*group, "_block").alias("_b"), F.lag("end").over(Window.partitionBy(*group).orderBy("_block")).alias("_carry"))
    got = blocks.withColumn("_lag", F.lag(value).over(here)).withColumn("_b", F.struct(*group, "_block")).join(ends, "_b")
    return got.withColumn(name, F.coalesce("_lag", "_carry")).drop("_b", "_lag", "_carry")


def _doubled(links: DataFrame, is_open: str, follow: Callable[[DataFrame, DataFrame], DataFrame], name: str, max_rounds: int = 64) -> DataFrame:
    """Pointer doubling over links (_k, ptr, ...): while rows are open, each is joined with the row that it points at."""
    for _ in range(max_rounds):
        if links.where(is_open).isEmpty():
            return links
        target = links.select(F.col("_k").alias("_t"), *[F.col(c).alias(f"{c}2") for c in links.columns if c != "_k"])
        waiting = links.where(is_open).withColumn("_t", F.struct(F.col("_k.c").alias("c"), F.col("ptr").alias("x")))
        links = stage(links.where(f"not ({is_open})").unionByName(follow(waiting, target).select(links.columns)), name)
    raise RuntimeError(f"{name} did not settle in {max_rounds} rounds")


def _branch_positions(runs: DataFrame, turns: DataFrame) -> DataFrame:
    """(_k, before): the turns of the conversation that stand before each branch. runs: conv, up, n, q (turn quoted)."""
    kids = _hot_join(runs.where("q is not null").select("conv", "up", "q", _at("conv", "q").alias("_k")), turns.select(_at("conv", "turn").alias("_k"), F.col("up").alias("p")))
    # from the last child to the first: those on earlier turns last, of one turn the later branches last
    kids = in_blocks(kids.select("conv", "p", "q", F.bitwise_not("up").alias("o"), "up"), ["conv", "p", "q", "o"], "kids")
    first = kids.groupBy("conv", "p").agg(F.max(F.struct("q", "o", "up"))["up"].alias("child")).select(_at("conv", "p").alias("_k"), "child")
    placed = _previous(kids, ["conv", "p"], ["q", "o"], "up", "sib").select(_at("conv", "up").alias("_k"), "p", "sib")
    tree = stage(runs.select(_at("conv", "up").alias("_k"), "n").join(placed, "_k", "left").join(first, "_k", "left"), "tree")
    ways = tree.select("_k", F.col("sib").alias("out"), F.when(F.col("sib").isNull(), F.col("p")).alias("ptr"))

    def climb(a: DataFrame, b: DataFrame) -> DataFrame:
        got = a.join(b, "_t").withColumn("out", F.col("out2"))
        return got.withColumn("ptr", F.when(F.col("out").isNull(), F.col("ptr2")))

    ways = _doubled(ways, "out is null and ptr is not null", climb, "ways").select("_k", "out")
    after = tree.join(ways, "_k").select("_k", "n", F.coalesce("child", "out").alias("next"))
    before = after.where("next is not null").select(F.struct(F.col("_k.c").alias("c"), F.col("next").alias("x")).alias("_k"), F.col("_k.x").alias("ptr"), F.col("n").alias("before"))
    sums = stage(tree.select("_k").join(before, "_k", "left").select("_k", "ptr", F.coalesce("before", F.lit(0)).alias("before")), "sums")

    def add(a: DataFrame, b: DataFrame) -> DataFrame:
        return a.join(b, "_t").withColumn("before", F.col("before") + F.col("before2")).withColumn("ptr", F.col("ptr2"))

    return _doubled(sums, "ptr is not null", add, "sums").select("_k", "before")


def link_quotes(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv, turn, role, text, parent_turn, linked_by, n_quotes, branch, position) for every message."""
    src = messages.select(F.col(conv).alias("conv"), F.col(turn).cast("long").alias("turn"), F.col(role).alias("role"), F.col(text).alias("text"))
    kind = dict(src.dtypes)["conv"]
    parsed = src.mapInArrow(_parse_batches, f"conv {kind}, turn long, role string, text string, own array<binary>, quoted array<struct<level: int, h: binary>>")
    parsed = stage(parsed, "parsed")
    asked = parsed.where("size(quoted) > 0").select("conv", "turn", F.explode("quoted").alias("q")).select("conv", "turn", "q.level", _at("conv", "q.h").alias("_k"))
    wrote = parsed.where("turn is not null").select("conv", "turn", F.explode("own").alias("h")).groupBy("conv", "h").agg(F.min("turn").alias("from"))
    hits = _hot_join(asked, wrote.select(_at("conv", "h").alias("_k"), "from")).where("from < turn")
    by_quote = hits.groupBy("conv", "turn").agg(F.min(F.struct("level", F.bitwise_not("from").alias("neg"))).alias("m"))
    by_quote = by_quote.select(_at("conv", "turn").alias("_k"), F.bitwise_not("m.neg").alias("quoted_turn"))
    # one row per (conversation, turn) from here on
    turns = parsed.where("turn is not null").select("conv", "turn").distinct().withColumn("_k", _at("conv", "turn")).join(by_quote, "_k", "left").drop("_k")
    turns = _previous(in_blocks(turns, ["conv", "turn"], "turns"), ["conv"], ["turn"], "turn", "previous")
    starts = F.coalesce(F.col("previous").isNull() | (F.col("quoted_turn") < F.col("previous")), F.lit(False))
    turns = stage(turns.withColumn("_s", F.when(starts, F.col("turn"))), "turns")
    # branch: the latest turn so far that starts one; place: how many turns of the conversation come before
    before = Window.partitionBy("conv").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = turns.groupBy("conv", "_block").agg(F.max("_s").alias("top"), F.count("*").alias("n"))
    blocks = blocks.select(F.struct("conv", "_block").alias("_b"), F.max("top").over(before).alias("top_before"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n_before"))
    here = Window.partitionBy("conv", "_block").orderBy("turn")
    turns = turns.withColumn("_top", F.max("_s").over(here.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_n", F.row_number().over(here))
    turns = turns.withColumn("_b", F.struct("conv", "_block")).join(blocks, "_b")
    turns = turns.select("conv", "turn", "quoted_turn", F.coalesce("quoted_turn", "previous").alias("parent_turn"), F.coalesce("_top", "top_before").alias("up"), (F.col("n_before") + F.col("_n")).alias("place"))
    turns = stage(turns, "branches")
    runs = turns.groupBy("conv", "up").agg(F.count("*").alias("n"), F.min("place").alias("first"), F.min(F.when(F.col("turn") == F.col("up"), F.col("quoted_turn"))).alias("q"))
    runs = stage(runs, "runs")
    heads = runs.select(_at("conv", "up").alias("_k"), "n", "first").join(_branch_positions(runs, turns), "_k")
    heads = stage(heads.select("_k", F.col("n").alias("_n"), (F.col("before") - F.col("first")).alias("shift")), "heads")
    total = heads.agg(F.sum("_n")).first()[0] or 0
    placed = join_unique(turns.withColumn("_k", _at("conv", "up")), heads, "_k", "_n", total)
    placed = placed.select(_at("conv", "turn").alias("_k"), "parent_turn", "quoted_turn", F.col("up").alias("branch"), (F.col("place") + F.col("shift")).cast("long").alias("position"))
    out = parsed.withColumn("_k", _at("conv", "turn")).join(placed, "_k", "left")
    by = F.when(F.col("quoted_turn").isNotNull(), "quote").when(F.col("parent_turn").isNotNull(), "previous").otherwise("none")
    return out.select(
        F.col("conv").alias(conv), F.col("turn").alias(turn), F.col("role").alias(role), F.col("text").alias(text), "parent_turn", by.alias("linked_by"),
        F.size("quoted").cast("long").alias("n_quotes"), "branch", "position",
    )


def as_chat(linked: DataFrame, role: str = "role", text: str = "text") -> DataFrame:
    """A column `chat` with the message as a role-tagged turn; in order of position they make the conversation."""
    return linked.withColumn("chat", F.concat(F.lit("<|"), F.coalesce(role, F.lit("user")), F.lit("|>\n"), F.coalesce(text, F.lit("")), F.lit("\n")))


def op4_quotation_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_chat(link_quotes(read(spark, sf_dir, "conversations")))
