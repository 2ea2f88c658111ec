"""Language ID by segmentation-marginalised unigrams over a fixed public vocabulary.

Every language has a probability for each piece of the vocabulary. The probability of a word is the sum over all its
segmentations into pieces, by a forward recursion; pieces never cross white space, so a text is the product over its
words and each distinct word is scored once per worker. Piece probabilities are learned by expectation maximisation
(forward-backward expected counts) on the words of a bounded sample of labelled rows (the first `per_language` of each
language by a hash of the key), one distributed pass per round; every text is scored whole. The driver holds the
vocabulary times the languages, both fixed by parameters, never a function of the texts.

Defined results: null text or text without a letter is `und` with score 0; without any training row all texts are
`und`; characters outside the vocabulary fall back to byte pieces, so every word has a segmentation; equal scores go to
the first language in order; very long texts and words are scored whole; repeated rows are scored alike and count as
often as they come in training; a null key is not held out; extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import read, stage

MARK = "▁"
_state: dict = {}


def default_vocabulary() -> str:
    from pathunion import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class Vocabulary:
    def __init__(self, path: str):
        from sentencepiece import SentencePieceProcessor

        sp = SentencePieceProcessor(model_file=path)
        self.size = sp.get_piece_size()
        self.id = {sp.id_to_piece(i): i for i in range(self.size) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))}
        self.byte = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.longest = max(map(len, self.id))

    def lattice(self, word: str) -> list[tuple[int, int, tuple[int, ...]]]:
        """(start, end, pieces): each piece in the word, and the bytes of characters that are no piece, end by end."""
        s = MARK + word
        out = []
        for e in range(1, len(s) + 1):
            for b in range(max(0, e - self.longest), e):
                if (i := self.id.get(s[b:e])) is not None:
                    out.append((b, e, (i,)))
            if s[e - 1] not in self.id:
                out.append((e - 1, e, tuple(self.byte[x] for x in s[e - 1].encode("utf-8", "surrogatepass"))))
        return out


def vocabulary(path: str) -> Vocabulary:
    if _state.get("path") != path:
        _state.clear()
        _state.update(path=path, vocabulary=Vocabulary(path))
    return _state["vocabulary"]


def forward(lattice: list, p: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Forward sums (n + 1 x languages), rescaled at each position, and the logs of the scale up to each position."""
    k = p.shape[1]
    a, scale = np.zeros((n + 1, k)), np.zeros((n + 1, k))
    a[0] = 1.0
    at = 0
    for e in range(1, n + 1):
        base, total = scale[e - 1], np.zeros(k)
        while at < len(lattice) and lattice[at][1] == e:
            b, _, ids = lattice[at]
            q = p[ids[0]] if len(ids) == 1 else p[list(ids)].prod(axis=0)
            total = total + a[b] * np.exp(scale[b] - base) * q
            at += 1
        s = np.where(total > 0, total, 1e-300)
        a[e], scale[e] = total / s, base + np.log(s)
    return a, scale


class Pieces:
    """Vectorised lookup of substrings: a rolling hash into an open table of the vocabulary."""

    M, K, BITS = np.uint64(0x100000001B3), np.uint64(0x9E3779B97F4A7C15), 22

    def __init__(self, v: Vocabulary):
        keys = np.array([self.whole(x) for x in v.id], dtype=np.uint64)
        ids = np.array(list(v.id.values()), dtype=np.int32)
        self.none, self.probes = v.size, 1
        self.table, self.value = np.zeros(1 << self.BITS, dtype=np.uint64), np.full(1 << self.BITS, v.size, dtype=np.int32)
        for k, i, at in zip(keys, ids, self.slot(keys).tolist(), strict=True):
            n = 1
            while self.table[at]:
                at, n = (at + 1) & ((1 << self.BITS) - 1), n + 1
            self.table[at], self.value[at], self.probes = k, i, max(self.probes, n)

    @classmethod
    def whole(cls, s: str) -> int:
        h = 0xCBF29CE484222325
        for c in s:
            h = ((h * int(cls.M)) + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
        return h

    def slot(self, h: np.ndarray) -> np.ndarray:
        return ((h * self.K) >> np.uint64(64 - self.BITS)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        at = self.slot(h)
        out = np.where(self.table[at] == h, self.value[at], self.none)
        for _ in range(self.probes - 1):
            at = (at + 1) & ((1 << self.BITS) - 1)
            hit = self.table[at] == h
            out[hit] = self.value[at[hit]]
        return out


def same_length(words: list[str]) -> Iterator[tuple[list[int], np.ndarray]]:
    """(positions, code points with the mark in front) of words by length, in chunks of bounded size."""
    by: dict[int, list[int]] = {}
    for i, w in enumerate(words):
        by.setdefault(len(w), []).append(i)
    for n, at in sorted(by.items()):
        for lo in range(0, len(at), 16_384):
            part = at[lo : lo + 16_384]
            raw = "".join(MARK + words[i] for i in part).encode("utf-32-le", "surrogatepass")
            yield part, np.frombuffer(raw, dtype="<u4").reshape(len(part), n + 1)


def steps(codes: np.ndarray, v: Vocabulary, pieces: Pieces) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]]:
    """(start, end, rows, pieces, code points) in order of end; pieces is empty where a character falls back to bytes."""
    h: dict[int, np.ndarray] = {}
    for e in range(1, codes.shape[1] + 1):
        c = codes[:, e - 1].astype(np.uint64) + np.uint64(1)
        for b in range(max(0, e - v.longest), e):
            h[b] = (h[b] if b in h else np.full(len(c), 0xCBF29CE484222325, dtype=np.uint64)) * pieces.M + c
            ids = pieces.find(h[b])
            rows = np.flatnonzero(ids != pieces.none)
            if len(rows):
                yield b, e, rows, ids[rows], codes[:0, 0]
            if b == e - 1 and len(rows) < len(ids):
                rows = np.flatnonzero(ids == pieces.none)
                yield b, e, rows, ids[:0], codes[rows, e - 1]


def bytes_of(c: int, v: Vocabulary) -> list[int]:
    return [v.byte[x] for x in chr(c).encode("utf-8", "surrogatepass")]


def factors(ids: np.ndarray, chars: np.ndarray, v: Vocabulary, p: np.ndarray) -> np.ndarray:
    if not len(chars):
        return p[ids]
    values, at = np.unique(chars, return_inverse=True)
    return np.stack([p[bytes_of(int(c), v)].prod(axis=0) for c in values])[at]


#: Longer words take the recursion that rescales at each character.
PLAIN = 48


def log_words(words: list[str], v: Vocabulary, pieces: Pieces, p: np.ndarray) -> np.ndarray:
    """Log of the summed probability of all segmentations, words x languages."""
    out = np.empty((len(words), p.shape[1]))
    short = [i for i, w in enumerate(words) if len(w) < PLAIN]
    for part, codes in same_length([words[i] for i in short]):
        a = [np.ones((len(part), p.shape[1]))] + [np.zeros((len(part), p.shape[1])) for _ in range(codes.shape[1])]
        for b, e, rows, ids, chars in steps(codes, v, pieces):
            a[e][rows] += a[b][rows] * factors(ids, chars, v, p)
        out[[short[i] for i in part]] = np.log(np.maximum(a[-1], 1e-300))
    slow = np.ones(len(words), dtype=bool)
    slow[short] = out[short].min(axis=1) < -640
    for i in np.flatnonzero(slow):
        out[i] = forward(v.lattice(words[i]), p, len(words[i]) + 1)[1][-1]
    return out


def expected(words: list[str], counts: np.ndarray, v: Vocabulary, pieces: Pieces, p: np.ndarray) -> np.ndarray:
    """Expected piece counts (pieces x languages) of words with counts (words x languages)."""
    got = np.zeros((v.size, p.shape[1]))
    for part, codes in same_length([w for w in words]):
        n, k = codes.shape[1], p.shape[1]
        if n > PLAIN:
            for i in part:
                got += _expected_long(words[i], counts[i], v, p)
            continue
        todo = list(steps(codes, v, pieces))
        f = [factors(ids, chars, v, p) for _, _, _, ids, chars in todo]
        a = [np.ones((len(part), k))] + [np.zeros((len(part), k)) for _ in range(n)]
        z = [np.zeros((len(part), k)) for _ in range(n)] + [np.ones((len(part), k))]
        for (b, e, rows, _, _), q in zip(todo, f, strict=True):
            a[e][rows] += a[b][rows] * q
        for (b, e, rows, _, _), q in sorted(zip(todo, f, strict=True), key=lambda x: -x[0][1]):
            z[b][rows] += z[e][rows] * q
        w = counts[part] / np.maximum(a[n], 1e-300)
        for (b, e, rows, ids, chars), q in zip(todo, f, strict=True):
            share = a[b][rows] * q * z[e][rows] * w[rows]
            if len(chars):
                for c, x in zip(chars.tolist(), share, strict=True):
                    for i in bytes_of(c, v):
                        got[i] += x
            else:
                for j in range(k):
                    got[:, j] += np.bincount(ids, weights=share[:, j], minlength=v.size)
    return got


def _expected_long(word: str, count: np.ndarray, v: Vocabulary, p: np.ndarray) -> np.ndarray:
    lat, n, k = v.lattice(word), len(word) + 1, p.shape[1]
    a, scale = forward(lat, p, n)
    b, back = np.zeros((n + 1, k)), np.zeros((n + 1, k))
    b[n] = 1.0
    by_start: dict[int, list] = {}
    for x in lat:
        by_start.setdefault(x[0], []).append(x)
    for s in range(n - 1, -1, -1):
        base, total = back[s + 1], np.zeros(k)
        for _, e, ids in by_start.get(s, ()):
            total = total + b[e] * np.exp(back[e] - base) * p[list(ids)].prod(axis=0)
        z = np.where(total > 0, total, 1e-300)
        b[s], back[s] = total / z, base + np.log(z)
    got = np.zeros((v.size, k))
    for s, e, ids in lat:
        share = a[s] * b[e] * p[list(ids)].prod(axis=0) * np.exp(scale[s] + back[e] - scale[n]) * count
        for i in ids:
            got[i] += share
    return got


class Scorer:
    """A worker's word scores under one model; the memo is bounded in bytes, whatever the number of languages."""

    def __init__(self, path: str, probs: np.ndarray, most_bytes: int = 128 << 20):
        self.v, self.p = vocabulary(path), probs
        self.most = max(4096, most_bytes // (8 * probs.shape[1] + 150))
        self.pieces = pieces_of(path)
        self.row: dict[str, int] = {}
        self.logs = np.empty((4096, probs.shape[1]))

    def rows(self, words: list[str]) -> np.ndarray:
        """The row of each distinct word in `logs`, which doubles as it fills."""
        if len(self.row) > self.most:
            self.row.clear()
        new = [w for w in words if w not in self.row]
        if new:
            n, need = len(self.row), len(self.row) + len(new)
            if need > len(self.logs):
                grown = np.empty((max(need, 2 * len(self.logs)), self.logs.shape[1]))
                grown[:n] = self.logs[:n]
                self.logs = grown
            for lo in range(0, len(new), 16_384):
                part = new[lo : lo + 16_384]
                self.logs[n + lo : n + lo + len(part)] = log_words(part, self.v, self.pieces, self.p)
            self.row.update(zip(new, range(n, need), strict=True))
        return np.fromiter(map(self.row.__getitem__, words), dtype=np.int64, count=len(words))

    def totals(self, texts: pa.Array) -> Iterator[np.ndarray]:
        """The summed logs of each text's words, one row of languages for each text."""
        split = pc.utf8_split_whitespace(texts)
        coded = split.flatten().dictionary_encode()
        words = coded.dictionary.to_numpy(zero_copy_only=False).tolist()
        at = self.rows(words)[coded.indices.to_numpy(zero_copy_only=False)]
        cut = (np.asarray(split.offsets) - split.offsets[0].as_py()).tolist()
        step = max(1024, (1 << 22) // self.logs.shape[1])  # words of a long text whose logs are gathered at once
        for i, j in zip(cut, cut[1:]):
            out = np.zeros(self.logs.shape[1])
            for lo in range(i, j, step):
                out += self.logs[at[lo : min(lo + step, j)]].sum(axis=0)
            yield out


def pieces_of(path: str) -> Pieces:
    v = vocabulary(path)
    if "pieces" not in _state:
        _state["pieces"] = Pieces(v)
    return _state["pieces"]


def scorer(path: str, probs: np.ndarray) -> Scorer:
    if _state.get("scored") is not probs:
        _state.update(scored=probs, scorer=Scorer(path, probs))
    return _state["scorer"]


def _count_words(languages: list[str]):
    at = {x: i for i, x in enumerate(languages)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[Counter] = [Counter() for _ in languages]

        def out() -> pa.RecordBatch:
            li, w, n = [], [], []
            for i, c in enumerate(held):
                li += [i] * len(c)
                w += c.keys()
                n += c.values()
                c.clear()
            return pa.RecordBatch.from_arrays([pa.array(li, pa.int32()), pa.array(w, pa.string()), pa.array(n, pa.int64())], ["l", "w", "n"])

        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held[at[lang]].update((text or "").split())
                if sum(map(len, held)) > 200_000:
                    yield out()
        yield out()

    return run


def _expect(path: str, p: np.ndarray | None, languages: int):
    """Expected piece counts of a part of the word table; the first round takes all pieces as equally likely."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v, pieces = vocabulary(path), pieces_of(path)
        q = np.full((v.size, languages), 1e-3) if p is None else p
        got = np.zeros((v.size, languages))
        for batch in batches:
            words, ls, ns = (c.to_pylist() for c in batch.columns)
            for lo in range(0, len(words), 8192):
                counts = np.zeros((len(words[lo : lo + 8192]), languages))
                for i, (l_, n_) in enumerate(zip(ls[lo : lo + 8192], ns[lo : lo + 8192], strict=True)):
                    counts[i, l_] = n_
                got += expected(words[lo : lo + 8192], counts, v, pieces, q)
        i, j = np.nonzero(got > 1e-9)
        yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(j.astype(np.int32)), pa.array(got[i, j])], ["piece", "l", "n"])

    return run


def sample_rows(train: DataFrame, key: str, lang: str, text: str, per_language: int, max_languages: int) -> tuple[list[str], DataFrame]:
    """The languages, and of each the per_language rows (lang, text) that come first by a hash of key and text.

    A coarse cut by the hash leaves about twice as many for the exact order, so no language meets one task; the cut is
    a 62-bit fraction, fine enough for any number of rows.
    """
    known = train.where(F.col(lang).isNotNull()).select(F.col(lang).alias("_l"), F.col(text).alias("_t"), F.xxhash64(F.lit("lid"), F.col(key)).alias("_h"))
    rows = known.groupBy("_l").count().limit(max_languages + 1).collect()
    if len(rows) > max_languages:
        raise ValueError(f"more than {max_languages} languages: raise max_languages, the model holds a column for each")
    whole = 1 << 62
    cuts = [(r["_l"], min(whole, whole * 2 * (per_language + 50) // r["count"])) for r in rows]
    limits = train.sparkSession.createDataFrame(cuts, "_n string, _cut long")  # a row for each language
    coarse = known.join(F.broadcast(limits), F.col("_l") == F.col("_n")).where(F.pmod("_h", F.lit(whole)) < F.col("_cut"))
    first = Window.partitionBy("_l").orderBy("_h", "_t")
    exact = coarse.withColumn("_r", F.row_number().over(first)).where(F.col("_r") <= per_language)
    return sorted(r["_l"] for r in rows), exact.select(F.col("_l").alias("lang"), F.col("_t").alias("text"))


def learn(train: DataFrame, key: str, text: str, lang: str, path: str, rounds: int = 2, smooth: float = 0.1, per_language: int = 1000, max_languages: int = 200) -> tuple[list[str], np.ndarray]:
    """(languages in order, probabilities: pieces x languages), from per_language rows of each language at most.

    The model that is broadcast to score has 8 bytes for each piece and language: 51 MB at max_languages.
    """
    languages, train = sample_rows(train, key, lang, text, per_language, max_languages)
    size = vocabulary(path).size
    if not languages:
        return [], np.zeros((size, 0))
    counts = train.mapInArrow(_count_words(languages), "l int, w string, n long")
    table = counts.groupBy("w", "l").agg(F.sum("n").alias("n")).groupBy("w").agg(F.collect_list("l").alias("ls"), F.collect_list(F.col("n").cast("double")).alias("ns"))
    table = stage(table, "words")
    p = None
    for r in range(rounds + 1):
        found = table.mapInArrow(_expect(path, p, len(languages)), "piece int, l int, n double").groupBy("piece", "l").agg(F.sum("n").alias("n"))
        c = np.full((size, len(languages)), smooth)
        pdf = found.toPandas()
        np.add.at(c, (pdf["piece"].to_numpy(), pdf["l"].to_numpy()), pdf["n"].to_numpy())
        p = c / c.sum(axis=0)
    return languages, p


def predict(docs: DataFrame, key: str, text: str, languages: list[str], p: np.ndarray, path: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """(key, keep..., lang_pred, score): the language with the largest summed probability and its posterior."""
    sent = docs.sparkSession.sparkContext.broadcast(p.astype(np.float64))
    names = list(languages)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score_of = scorer(path, sent.value)
        for batch in batches:
            texts = batch.column(batch.num_columns - 1)
            pred, score = ["und"] * len(texts), [0.0] * len(texts)
            lettered = pc.indices_nonzero(pc.fill_null(pc.match_substring_regex(texts, r"\pL"), False)) if names else pa.array([], pa.uint64())
            size = np.cumsum(pc.binary_length(texts.take(lettered)).to_numpy(zero_copy_only=False))
            lo = 0
            while lo < len(lettered):  # chunks of about 8 MB of text
                hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + (1 << 23), side="right")))
                at = lettered.slice(lo, hi - lo)
                for i, total in zip(at.to_pylist(), score_of.totals(texts.take(at)), strict=True):
                    e = np.exp(total - total.max())
                    best = int(total.argmax())
                    pred[i], score[i] = names[best], float(e[best] / e.sum())
                lo = hi
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(pred, pa.string()), pa.array(score, pa.float64())], [*batch.schema.names[:-1], "lang_pred", "score"])

    src = docs.select(key, *keep, F.col(text).alias("_text"))
    kinds = ", ".join(f"`{n}` {t}" for n, t in src.dtypes[:-1])
    return src.mapInArrow(run, f"{kinds}, lang_pred string, score double")


def op2_lang_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang", F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False)).alias("held_out"))
    path = default_vocabulary()
    languages, p = learn(docs.where("not held_out"), "doc_id", "text", "lang", path)
    return predict(docs, "doc_id", "text", languages, p, path, ("held_out",))
