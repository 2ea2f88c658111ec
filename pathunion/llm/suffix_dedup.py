"""Suffix-array dedup: every byte covered by a `length`-byte string that starts earlier as well is removed.

All texts together are far too large for one suffix array, so the suffixes that can matter are brought together first.
Winnowing picks, in each window of `length` bytes, the gram of `gram` bytes with the least hash (the leftmost of
equals): equal windows pick equal grams at equal places. A run of windows that pick one gram is a context. Contexts
are keyed by the gram's hash and their own; repeats of a whole context are settled by the sort alone, and contexts
that share a gram but differ go, one of each kind, to a two-stage suffix sort whose neighbours with `length` common
characters are equal windows. The earliest start of equal windows stays.

Scale. One shuffle of a row per context (about one for 35 bytes of text), combined before it in each batch; the sorted
stream behind it holds one row at a time, however hot a gram. Suffix sorts take up to about `batch` bytes: small gram
groups together, a larger one in parts by a hash of the context's place, each sorted by itself. What is equal across the
parts of a group meets as the digests of the windows that came first in each part, by a partially aggregated minimum:
one method at any size of a group. Texts are joined twice by key. Nothing is collected.

Defined results: null text is empty (0 bytes, hash of nothing), shorter texts keep all; matches never cross documents;
ties go to the smaller key, then to the earlier place; rows that repeat a key with the same text count as one document
and get the same result; a null key takes no part in matching; very long texts are taken whole; an empty table gives an
empty one; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, stage
from .shingles import mix64
from .suffix_sort import common_prefixes, joined, suffix_array

LENGTH, GRAM = 100, 32
_M = 0x9E3779B97F4A7C15 | 1
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """M**k and its inverse modulo 2**64, for k up to n."""
    if len(_powers.get("up", ())) < n:
        size = max(n, 1 << 17)
        for name, m in (("up", _M), ("down", pow(_M, -1, 1 << 64))):
            p = np.full(size, m, dtype=np.uint64)
            p[0] = 1
            _powers[name] = np.cumprod(p, dtype=np.uint64)
    return _powers["up"], _powers["down"]


_BYTE = mix64(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x2545F4914F6CDD1D))


def contexts(raw: bytes, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(gram hash, context hash, first window, windows) of a text's contexts in order."""
    n = len(raw)
    if n < length:
        z = np.zeros(0, dtype=np.int64)
        return z, z, z, z
    up, down = powers(n + 1)
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(_BYTE[np.frombuffer(raw, dtype=np.uint8)] * up[:n], out=sums[1:])
    g = mix64((sums[gram:] - sums[: n - gram + 1]) * down[: n - gram + 1])
    width = length - gram + 1
    at, size = np.arange(len(g)), 1
    while size < width:  # argument of the least hash, leftmost, in windows of doubling size
        step = min(size, width - size)
        a, b = at[: len(at) - step], at[step:]
        at = np.where(g[a] <= g[b], a, b)
        size += step
    lo = np.concatenate([[0], np.flatnonzero(at[1:] != at[:-1]) + 1])
    count = np.diff(np.append(lo, len(at)))
    pick = at[lo]
    end = lo + count - 1 + length
    ctx = mix64((sums[end] - sums[lo]) * down[lo] + (pick - lo).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) + (end - lo).astype(np.uint64))
    return g[pick].view(np.int64), ctx.view(np.int64), lo, count


_ROW = "route long, gram long, ctx long, doc long, lo int, n int, done boolean"


def _scan(length: int, gram: int):
    """Contexts of each batch; a context seen before in the batch is settled here and does not travel by its gram."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist()
            at = 0
            while at < len(keys):
                parts, docs, held = [], [], 0
                while at < len(keys) and held < 1 << 24:
                    if keys[at] is not None and texts[at] is not None:
                        c = contexts(texts[at], length, gram)
                        parts.append(c)
                        docs.append(np.full(len(c[0]), keys[at], dtype=np.int64))
                        held += len(texts[at])
                    at += 1
                if not parts:
                    continue
                g, ctx, lo, n = (np.concatenate(x) for x in zip(*parts, strict=True))
                doc = np.concatenate(docs)
                by = np.lexsort((lo, doc, ctx, g))
                g, ctx, lo, n, doc = g[by], ctx[by], lo[by], n[by], doc[by]
                done = np.zeros(len(g), dtype=bool)
                done[1:] = (g[1:] == g[:-1]) & (ctx[1:] == ctx[:-1]) & ((doc[1:] != doc[:-1]) | (lo[1:] != lo[:-1]))
                route = np.where(done, mix64(doc.view(np.uint64) + lo.astype(np.uint64)).view(np.int64), g)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(route), pa.array(g), pa.array(ctx), pa.array(doc), pa.array(lo.astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(done)],
                    ["route", "gram", "ctx", "doc", "lo", "n", "done"],
                )

    return run


def _settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Over rows sorted by gram, context, document and place: repeats of a context, and the first of each context
    whose gram has several. State is one row: the last first-of-its-context, and whether it went out."""
    names = ["gram", "doc", "lo", "n", "open"]
    last: tuple | None = None  # gram, ctx, doc, lo, n, sent

    for batch in batches:
        if not batch.num_rows:
            continue
        g, ctx, doc, lo, n = (batch.column(i).to_numpy() for i in range(1, 6))
        done = batch.column(6).to_numpy(zero_copy_only=False)
        settled = np.flatnonzero(done)
        out = [(g[settled], doc[settled], lo[settled], n[settled], np.zeros(len(settled), dtype=bool))]
        live = np.flatnonzero(~done)
        g, ctx, doc, lo, n = (x[live] for x in (g, ctx, doc, lo, n))
        if len(g):
            same_g, same_c = np.zeros(len(g), dtype=bool), np.zeros(len(g), dtype=bool)
            same_g[1:] = g[1:] == g[:-1]
            same_c[1:] = same_g[1:] & (ctx[1:] == ctx[:-1])
            if last is not None:
                same_g[0] = g[0] == last[0]
                same_c[0] = same_g[0] and ctx[0] == last[1]
            first = np.flatnonzero(~same_c)
            owner = np.searchsorted(first, np.arange(len(g)), side="right") - 1  # -1: the context of the last batch
            od = np.where(owner >= 0, doc[first[owner]] if len(first) else doc, last[2] if last else 0)
            ol = np.where(owner >= 0, lo[first[owner]] if len(first) else lo, last[3] if last else 0)
            rep = np.flatnonzero(same_c & ((doc != od) | (lo != ol)))
            out.append((g[rep], doc[rep], lo[rep], n[rep], np.zeros(len(rep), dtype=bool)))
            joins = same_g[first]  # this first has another context of its gram before it
            after = np.append(joins[1:], False)
            send = first[joins | after]
            out.append((g[send], doc[send], lo[send], n[send], np.ones(len(send), dtype=bool)))
            if last is not None and not last[5] and len(first) and joins[0]:
                out.append(tuple(np.array([x]) for x in (last[0], last[2], last[3], last[4])) + (np.ones(1, dtype=bool),))
            if len(first):
                f = first[-1]
                last = (g[f], ctx[f], doc[f], lo[f], n[f], bool(joins[-1]))
        cols = [np.concatenate(c) for c in zip(*out, strict=True)]
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)


def _cut(length: int):
    """The bytes of each context asked for, from its document's text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for doc, raw, at in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()).to_pylist(), batch.column(2).to_pylist(), strict=True):
                rows += [(x["gram"], doc, x["lo"], raw[x["lo"] : x["lo"] + x["n"] - 1 + length]) for x in at]
                if len(rows) > 20_000:
                    yield _cut_batch(rows)
                    rows = []
            yield _cut_batch(rows)

    return run


def _cut_batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 4
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["gram", "doc", "lo", "raw"])


def repeated_windows(doc: np.ndarray, lo: np.ndarray, raw: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Windows of these strings, by their suffix array: (document, start) of those that start earlier in another of
    them, and (string, place in it) of the first of each."""
    text, starts = joined(raw)
    order = suffix_array(text, length + 5)
    owner = np.searchsorted(starts, order, side="right") - 1
    place = order - starts[owner]
    sizes = np.array([len(r) for r in raw], dtype=np.int64)
    keep = place + length <= sizes[owner]
    order, owner, place = order[keep], owner[keep], place[keep]
    run = np.cumsum(~common_prefixes(text, order, length))
    d, p = doc[owner], lo[owner] + place
    by = np.lexsort((p, d, run))
    run, d, p, owner, place = run[by], d[by], p[by], owner[by], place[by]
    first = np.ones(len(run), dtype=bool)
    first[1:] = run[1:] != run[:-1]
    lead = np.maximum.accumulate(np.where(first, np.arange(len(run)), 0))
    later = (d != d[lead]) | (p != p[lead])
    return d[later], p[later], owner[first], place[first]


def _as_spans(d: np.ndarray, p: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, from, to) of runs of windows."""
    by = np.lexsort((p, d))
    d, p = d[by], p[by]
    new = np.ones(len(d), dtype=bool)
    new[1:] = (d[1:] != d[:-1]) | (p[1:] > p[:-1] + 1)
    at = np.flatnonzero(new)
    end = np.append(at[1:], len(d))[: len(at)] - 1
    return d[at], p[at].astype(np.int64), p[end].astype(np.int64) + length


_FOUND = "doc long, lo long, hi long, a long, b long"


def _sort_groups(length: int, batch_bytes: int):
    """Over rows sorted by gram and part: spans (a, b null), and the first windows of parts that are not whole groups."""

    def out(rows: list[tuple]) -> pa.RecordBatch:
        doc, lo, raw = np.array([r[3] for r in rows]), np.array([r[4] for r in rows], dtype=np.int64), [r[5] for r in rows]
        d, p, who, place = repeated_windows(doc, lo, raw, length)
        d, p, end = _as_spans(d, p, length)
        cut = np.array([r[2] for r in rows], dtype=bool)[who]
        who, place = who[cut], place[cut]
        digests = b"".join(hashlib.blake2b(raw[i][k : k + length], digest_size=16).digest() for i, k in zip(who.tolist(), place.tolist(), strict=True))
        a = np.frombuffer(digests, dtype=np.int64).reshape(-1, 2)
        at, n, m = lo[who] + place, len(d), len(who)
        none = pa.nulls(n, pa.int64())
        cols = [pa.array(np.concatenate([d, doc[who]]).astype(np.int64)), pa.array(np.concatenate([p, at]).astype(np.int64)), pa.array(np.concatenate([end, at + length]).astype(np.int64))]
        cols += [pa.concat_arrays([none, pa.array(a[:, k].copy() if m else np.zeros(0, dtype=np.int64))]) for k in (0, 1)]
        return pa.RecordBatch.from_arrays(cols, ["doc", "lo", "hi", "a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size >= batch_bytes and row[:2] != held[-1][:2]:
                    yield out(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[5])
        if held:
            yield out(held)

    return run


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, batch: int = 1 << 20) -> DataFrame:
    """(doc, lo, hi): byte ranges, possibly overlapping, to remove from docs (id, text)."""
    rows = docs.mapInArrow(_scan(length, gram), _ROW).repartition("route").sortWithinPartitions("gram", "ctx", "doc", "lo")
    rows = stage(rows.mapInArrow(_settle, "gram long, doc long, lo int, n int, open boolean"), "repeats")
    whole = rows.where("not open").select("doc", F.col("lo").cast("long").alias("lo"), (F.col("lo") + F.col("n") - 1 + length).cast("long").alias("hi"))
    asked = rows.where("open").groupBy(F.col("doc").alias("id")).agg(F.collect_list(F.struct("gram", "lo", "n")).alias("at"))
    cut = stage(docs.join(asked, "id").select("id", "text", "at").mapInArrow(_cut(length), "gram long, doc long, lo int, raw binary"), "cuts")
    large = cut.groupBy("gram").agg(F.sum(F.octet_length("raw")).alias("bytes")).where(F.col("bytes") > batch)
    large = large.select("gram", F.ceil(F.col("bytes") / batch).alias("parts"))
    parted = cut.join(large, "gram", "left").withColumn("part", F.pmod(F.xxhash64("doc", "lo"), F.coalesce("parts", F.lit(1))))
    parted = parted.select("gram", "part", F.col("parts").isNotNull().alias("cut"), "doc", "lo", "raw").repartition("gram", "part").sortWithinPartitions("gram", "part", "doc", "lo")
    found = stage(parted.mapInArrow(_sort_groups(length, batch), _FOUND), "found")
    inside = found.where("a is null").select("doc", "lo", "hi")
    firsts = found.where("a is not null")
    least = firsts.groupBy("a", "b").agg(F.min(F.struct("doc", "lo")).alias("m"))
    across = firsts.join(least, ["a", "b"]).where((F.col("doc") != F.col("m.doc")) | (F.col("lo") != F.col("m.lo"))).select("doc", "lo", "hi")
    return stage(whole.unionByName(inside).unionByName(across), "spans")


def _remove(with_text: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, gone, runs, sha, kept = [], [], [], [], []
            for raw, spans in zip(batch.column(1).cast(pa.binary()).to_pylist(), batch.column(2).to_pylist(), strict=True):
                raw = raw or b""
                at, parts, count, end = 0, [], 0, -1
                for lo, hi in sorted((s["lo"], s["hi"]) for s in spans or ()):
                    if lo > end:
                        parts.append(raw[at:lo])
                        count += 1
                        at = end = hi
                    elif hi > end:
                        at = end = hi
                parts.append(raw[at:])
                rest = b"".join(parts)
                n.append(len(raw))
                gone.append(len(raw) - len(rest))
                runs.append(count)
                sha.append(hashlib.sha256(rest).hexdigest())
                kept.append(rest.decode("utf-8", "replace") if with_text else None)
            cols = [batch.column(0), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(runs, pa.int64()), pa.array(sha, pa.string())]
            yield pa.RecordBatch.from_arrays(cols + [pa.array(kept, pa.string())] * with_text, ["id", "n_bytes", "n_removed", "n_spans", "kept_sha256"] + ["text"] * with_text)

    return run


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", length: int = LENGTH, gram: int = GRAM, with_text: bool = False) -> DataFrame:
    """(key, n_bytes, n_removed, n_spans, kept_sha256[, text]) for every row of docs."""
    ids = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text"))
    spans = repeated_spans(ids, length, gram).groupBy(F.col("doc").alias("id")).agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))
    out = ids.join(spans, "id", "left").select("id", "text", "spans")
    schema = "id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", text string" * with_text
    return out.mapInArrow(_remove(with_text), schema).withColumnRenamed("id", key)


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(read(spark, sf_dir, "documents"))
