"""Packing token sequences by multiway Karmarkar-Karp differencing.

Each task tokenises its documents in a stream and packs them in groups of about `group_windows` windows. Full windows
are cut off long documents at once; what remains is cut into pieces of at most `piece` tokens. Differencing starts
with one partial partition per piece and always merges the two with the largest imbalance, the fullest windows of one
onto the emptiest of the other, so imbalances cancel. Where a window exceeds the capacity, the window count rises by
one and the group is differenced again. A group leaves `play` tokens of each window to the imbalance and hands what is above a
whole number of windows on to the next group of the task, so padding stays near play and one open window per task.

No shuffle: a task packs what it reads, memory is bounded by a group and one batch, and a task that runs again gives
the same sequences. Sequence ids hold the partition in their upper bits.

Defined results: null and empty texts are the end token alone; texts of any length are cut, each id lies in one piece;
repeated rows are packed as often as they come; an empty table gives no pieces; extra columns are ignored.
"""

from __future__ import annotations

import gc
import heapq
import json
import os
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from .common import read

CAPACITY, END = 2048, 1
_NO_ID = 0xFFFFFFFF
_TAIL = ".,;:!?|\"%$#&*"
_state: dict = {}


def default_tokenizer() -> str:
    from pathunion import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class _Recent:
    """A memo in two generations, each bounded in bytes: what is used stays, the rest goes with the older generation."""

    ENTRY = 150  # bytes of a key, a value and their slot beside their contents

    def __init__(self, most_bytes: int):
        self.most, self.held, self.now, self.old = most_bytes, 0, {}, {}

    def add(self, words: list[str], ids: list[bytes]) -> None:
        self.now.update(zip(words, ids, strict=True))
        self.held += self.ENTRY * len(words) + sum(map(len, words)) + sum(map(len, ids))

    def missing(self, words: set[str]) -> list[str]:
        """Those of words not in the newer generation that the older one lacks too; what it has moves on."""
        old = self.old
        known = [w for w in words if w in old] if old else []
        if known:
            self.add(known, [old[w] for w in known])
        return list(words.difference(known))

    def turn(self) -> None:
        if self.held > self.most:
            self.old, self.now, self.held = self.now, {}, 0


def _alphabet() -> dict[str, int]:
    """The printable characters that byte-level vocabularies write bytes with: printable Latin-1 as itself, then the rest."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class _Letters:
    """The vocabulary's merges on words of letters alone, by a merge engine that has no cost per call.

    The end of a word is a byte of its own that joins its last byte before any other merge; a token's rank is the place
    of the merge that makes it.
    """

    def __init__(self, path: str):
        import tiktoken

        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        byte, suffix = _alphabet(), model["end_of_word_suffix"]

        def raw(token: str) -> bytes:
            end = token.endswith(suffix) and token != suffix
            return bytes(byte[c] for c in (token[: -len(suffix)] if end else token)) + b"\xff" * end

        ranks = {bytes([b]): b for b in range(256)}
        ranks |= {bytes([b, 255]): 256 + b for b in range(255)}
        for pair in model["merges"]:
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            ranks.setdefault(raw(a) + raw(b), len(ranks))
        ids = {}
        for token, i in model["vocab"].items():
            if all(c in byte for c in token.removesuffix(suffix)):
                ids[raw(token)] = i
        self.table = np.full(max(ranks.values()) + 1, _NO_ID, dtype="<u4")
        for t, r in ranks.items():
            self.table[r] = ids.get(t, _NO_ID)
        self.core = tiktoken.Encoding("letters", pat_str=r"[^\n]+", mergeable_ranks=ranks, special_tokens={})._core_bpe

    def __call__(self, words: list[str]) -> list[bytes]:
        single, table = self.core.encode_single_piece, self.table
        got = [single(w.encode() + b"\xff") for w in words]
        n = np.fromiter(map(len, got), dtype=np.int64, count=len(got))
        ids = table[np.fromiter(chain.from_iterable(got), dtype=np.int64, count=int(n.sum()))]
        if len(ids) and ids.max() == _NO_ID:
            raise ValueError("the vocabulary merges letters into a token that it does not list")
        flat = ids.tobytes()
        cut = np.concatenate([[0], np.cumsum(n) * 4]).tolist()
        return [flat[a:b] for a, b in zip(cut, cut[1:])]


class WordIds:
    """Ids of a text by words: this tokenizer drops white space, and none of its pieces crosses it.

    Distinct words are looked up in a bounded memo of the worker. A word's trailing punctuation is a piece of its own whenever
    a letter or digit stands before it, and case is folded by the tokenizer, so only lower-case stems are encoded;
    folding is done here for characters below 256 alone, where it maps one to one and leaves composed forms alone.
    Stems of such letters are one piece and take the merges directly; anything else goes through the tokenizer.
    """

    def __init__(self, path: str, words: int = 900_000):
        """words: ordinary words (about 0.2 KB each) that a generation of the memo holds."""
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # one core for each task
        from tokenizers import Tokenizer

        self.tok, self.letters, self.memo = Tokenizer.from_file(path), _Letters(path), _Recent(200 * words)

    def _encode(self, words: list[str]) -> list[bytes]:
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.tok.encode_batch(words, add_special_tokens=False)]

    def _learn(self, words: list[str]) -> None:
        """Puts words that are new into the memo, their stems encoded in batches."""
        plain, other, parts = {}, {}, []
        for w in words:
            stem = w.rstrip(_TAIL)
            tail = w[len(stem) :]
            low = stem.lower()
            if tail and (not low or not low[-1].isalnum() or "<|" in w):
                stem, tail, low = w, "", w.lower()
            if not (stem.isascii() or max(stem) < "\u0100") or "<|" in w:
                low = stem
                other[low] = b""
            elif low.isalpha():
                plain[low] = b""
            else:
                other[low] = b""
            if tail:
                other[tail] = b""
            parts.append((low, tail))
        if plain:
            plain = dict(zip(plain, self.letters(list(plain)), strict=True))
        rest = list(other)
        for at in range(0, len(rest), 4096):
            plain.update(zip(rest[at : at + 4096], self._encode(rest[at : at + 4096]), strict=True))
        self.memo.add(words, [plain[s] + plain[t] if t else plain[s] for s, t in parts])

    def __call__(self, texts: pa.Array | list[str | None], chunk_bytes: int = 1 << 24) -> Iterator[np.ndarray]:
        """ids with the end token, text by text.

        A chunk's words become numbers in Arrow; only its distinct words meet the memo, and their ids are spread to
        the places of the words by one gather. Four separators that Arrow splits at are pieces to the tokenizer, so
        texts that hold one go through it whole.
        """
        texts = pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()), "")
        size = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False))
        lo = 0
        while lo < len(texts):
            hi = max(lo + 1, int(np.searchsorted(size, (size[lo - 1] if lo else 0) + chunk_bytes, side="right")))
            yield from self._chunk(texts.slice(lo, hi - lo))
            lo = hi

    def _chunk(self, texts: pa.Array) -> Iterator[np.ndarray]:
        self.memo.turn()
        split = pc.utf8_split_whitespace(texts)
        coded = split.flatten().dictionary_encode()
        words, at = coded.dictionary.to_numpy(zero_copy_only=False).tolist(), coded.indices.to_numpy(zero_copy_only=False)
        found = list(map(self.memo.now.get, words))
        holes = [i for i, f in enumerate(found) if f is None]
        if holes:
            new = self.memo.missing({words[i] for i in holes})
            if new:
                self._learn(new)
            of = self.memo.now.__getitem__
            for i in holes:
                found[i] = of(words[i])
        ids = np.frombuffer(b"".join(found), dtype="<u4")
        n = np.fromiter(map(len, found), dtype=np.int64, count=len(found)) >> 2
        first = np.cumsum(n) - n
        ends = np.cumsum(np.concatenate([[0], n[at]]))  # ids before each word of the chunk
        place = np.arange(ends[-1]) + np.repeat(first[at] - ends[:-1], n[at])
        odd = set(pc.indices_nonzero(pc.match_substring_regex(texts, "[\x1c-\x1f]")).to_pylist())
        flat, cut = ids[place], ends[np.asarray(split.offsets) - split.offsets[0].as_py()].tolist()
        end = np.array([END], dtype="<u4")
        for k, (i, j) in enumerate(zip(cut, cut[1:])):
            whole = np.frombuffer(self._encode([texts[k].as_py()])[0], dtype="<u4") if k in odd else flat[i:j]
            yield np.concatenate([whole, end])


def tokenizer(path: str, words: int) -> WordIds:
    """The worker's tokenizer with a memo of `words` words, twice at most."""
    if _state.get("key") != (path, words):
        _state.clear()
        _state.update(key=(path, words), ids=WordIds(path, words))
    return _state["ids"]


def difference(sizes: list[int], windows: int) -> list[list[int]]:
    """Karmarkar-Karp for many windows: indexes of sizes in each window, sums near equal."""
    heap: list[tuple[int, int, np.ndarray, list]] = []
    for i, s in enumerate(sizes):
        sums = np.zeros(windows, dtype=np.int64)
        sums[-1] = s
        heap.append((-s, i, sums, [None] * (windows - 1) + [i]))
    heapq.heapify(heap)
    count = len(sizes)
    while len(heap) > 1:
        _, _, sa, ma = heapq.heappop(heap)
        _, _, sb, mb = heapq.heappop(heap)
        both = sa + sb[::-1]
        order = both.argsort(kind="stable")
        sums = both[order]
        sums -= sums[0]
        mb = mb[::-1]
        tree = [(p if q is None else q if p is None else (p, q)) for p, q in [(ma[k], mb[k]) for k in order.tolist()]]
        count += 1
        heapq.heappush(heap, (-int(sums[-1]), count, sums, tree))

    def leaves(node: object) -> list[int]:
        out, todo = [], [node]
        while todo:
            x = todo.pop()
            if isinstance(x, tuple):
                todo += x
            elif x is not None:
                out.append(x)
        return sorted(out)

    return [leaves(x) for x in heap[0][3]] if heap else []


def windows_of(sizes: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    """The fewest windows, from the lower bound up, that differencing fills within the capacity."""
    n = max(1, -(-sum(sizes) // capacity))
    while True:
        out = difference(sizes, n)
        if all(sum(sizes[i] for i in w) <= capacity for w in out):
            return out
        n += 1


class _Packer:
    """Pieces of one task; a piece is (doc_id, start, ids, doc_tokens)."""

    def __init__(self, capacity: int, group_windows: int, piece: int, play: int):
        self.capacity, self.limit, self.piece, self.play = capacity, group_windows * capacity, piece, play
        self.open: list[tuple] = []
        self.held = 0

    def add(self, doc: int, ids: np.ndarray) -> Iterator[list[tuple]]:
        n, at = len(ids), 0
        while n - at >= self.capacity:
            yield [(doc, at, ids[at : at + self.capacity], n)]
            at += self.capacity
        while at < n:
            k = min(self.piece, n - at)
            self.open.append((doc, at, ids[at : at + k], n))
            self.held += k
            at += k
        if self.held >= self.limit:
            yield from self.flush(False)

    def flush(self, last: bool) -> Iterator[list[tuple]]:
        """Packs whole windows; unless it is the last group, what is above a whole number of them waits, cut if need be."""
        keep: list[tuple] = []
        if not last:
            windows = self.held // (self.capacity - self.play)
            over = self.held - windows * (self.capacity - self.play)
            while over and self.open:
                d, s, ids, n = self.open.pop()
                if len(ids) > over:
                    self.open.append((d, s, ids[: len(ids) - over], n))
                    s, ids = s + len(ids) - over, ids[len(ids) - over :]
                keep.append((d, s, ids, n))
                over -= len(ids)
        if self.open:
            sizes = [len(p[2]) for p in self.open]
            for w in windows_of(sizes, self.capacity):
                if w:
                    yield [self.open[i] for i in w]
        self.open, self.held = keep[::-1], sum(len(p[2]) for p in keep)


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def pack(docs: DataFrame, key: str = "doc_id", text: str = "text", capacity: int = CAPACITY, group_windows: int = 64, piece: int = 512, play: int = 8, tokenizer_path: str | None = None, with_ids: bool = False, memo: int = 900_000) -> DataFrame:
    """One row per piece; with_ids adds the ids themselves as array<int>.

    memo bounds the words whose ids a worker holds, by their bytes (0.2 KB an ordinary word, two generations): it trades
    memory for time and changes no result.
    """
    path = tokenizer_path or default_tokenizer()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = tokenizer(path, memo)
        packer = _Packer(capacity, group_windows, piece, play)
        sequence = TaskContext.get().partitionId() << 36
        rows: list[tuple] = []

        def place(window: list[tuple]) -> None:
            nonlocal sequence
            offset = 0
            for d, s, ids, n in window:
                raw = ids.tobytes()
                rows.append((d, s, len(ids), zlib.crc32(raw), n, sequence, offset, *([ids.astype(np.int32).tolist()] if with_ids else [])))
                offset += len(ids)
            sequence += 1

        def batch() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True)) if rows else [[]] * (7 + with_ids)
            rows.clear()
            kinds = [pa.int64()] * 7 + [pa.list_(pa.int32())] * with_ids
            names = [c.split()[0] for c in SCHEMA.split(", ")] + ["ids"] * with_ids
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

        collects = gc.isenabled()
        gc.disable()  # nothing here makes cycles, and the memo is large to walk
        try:
            for b in batches:
                for d, ids in zip(b.column(0).to_pylist(), ids_of(b.column(1)), strict=True):
                    for w in packer.add(d, ids):
                        place(w)
                    if len(rows) >= 5000:
                        yield batch()
            for w in packer.flush(True):
                place(w)
            yield batch()
        finally:
            if collects:
                gc.enable()

    return docs.select(docs[key].cast("long"), docs[text]).mapInArrow(run, SCHEMA + (", ids array<int>" if with_ids else ""))


def op9_karmarkar_karp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(read(spark, sf_dir, "documents"))
