"""Two-stage suffix sorting of many short byte strings at once, to a bounded depth, in numpy.

Suffixes smaller than their successors are sorted directly, by words of seven characters, refining ties only. All others
are induced: scanning the buckets of first characters upwards, each suffix found puts the one before it at the front
of its own bucket. A character is its byte plus one, 0 ends a string; order past an end or past `depth` is arbitrary.
"""

from __future__ import annotations

import numpy as np


def joined(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(characters of all strings, each with its end; start of each string)."""
    sizes = np.array([len(s) + 1 for s in strings], dtype=np.int64)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]]) if len(strings) else np.zeros(0, np.int64)
    text = np.zeros(int(sizes.sum()), dtype=np.int64)
    inside = np.ones(len(text), dtype=bool)
    inside[starts + sizes - 1] = False
    text[inside] = np.frombuffer(b"".join(strings), dtype=np.uint8).astype(np.int64) + 1
    return text, starts


def words(text: np.ndarray, depth: int) -> np.ndarray:
    """The seven characters from each position as one number; nothing counts past an end."""
    pad = np.concatenate([text, np.zeros(depth + 8, dtype=np.int64)])
    out, live = np.zeros(len(text) + depth, dtype=np.int64), np.ones(len(text) + depth, dtype=bool)
    for k in range(7):
        c = pad[k : k + len(out)]
        live &= c > 0
        out = (out << 9) | np.where(live, c, 0)
    return out


def smaller_than_next(text: np.ndarray) -> np.ndarray:
    """Whether the suffix at each position is smaller than the one after it; an end is the smallest of all."""
    n = len(text)
    nxt = np.append(text[1:], 0)
    change = np.flatnonzero(text != nxt)
    change = change if len(change) and change[-1] == n - 1 else np.append(change, n - 1)
    at = change[np.searchsorted(change, np.arange(n))]
    out = text[at] < nxt[at]
    out[text == 0] = True
    return out


def sort_directly(at: np.ndarray, word: np.ndarray, depth: int) -> np.ndarray:
    order = at[np.argsort(word[at], kind="stable")]
    w = word[order]
    group = np.concatenate([[0], np.cumsum(w[1:] != w[:-1])]) if len(order) else np.zeros(0, np.int64)
    for skip in range(7, depth, 7):
        size = np.bincount(group) if len(group) else np.zeros(0, np.int64)
        open_ = np.flatnonzero((size[group] > 1) & (word[order + skip - 7] & 511 > 0)) if len(group) else []
        if not len(open_):
            break
        g, pos = group[open_], order[open_]
        by = np.lexsort((word[pos + skip], g))
        g, pos = g[by], pos[by]
        order[open_] = pos
        w = word[pos + skip]
        cut = np.zeros(len(order), dtype=np.int64)
        cut[0] = 0
        fresh = np.ones(len(order), dtype=bool)
        fresh[1:] = group[1:] != group[:-1]
        inner = np.zeros(len(order), dtype=bool)
        inner[open_[1:]] = (w[1:] != w[:-1]) & (g[1:] == g[:-1])
        group = np.cumsum(fresh | inner) - 1
    return order


def suffix_array(text: np.ndarray, depth: int = 105) -> np.ndarray:
    """Positions of all suffixes in order of their first `depth` characters at least."""
    word = words(text, depth + 7)
    small = smaller_than_next(text)
    direct = sort_directly(np.flatnonzero(small), word, depth)
    heads = text[direct]
    top = int(text.max()) + 1 if len(text) else 0
    bounds = np.searchsorted(heads, np.arange(top + 1))
    front: list[list[np.ndarray]] = [[] for _ in range(top)]
    out = []
    for c in range(top):
        induced = front[c]
        last = np.concatenate(induced) if induced else np.zeros(0, np.int64)
        parts = [last]
        while len(last):  # runs of one character: each round adds the suffixes one longer
            before = last[last > 0] - 1
            last = before[~small[before] & (text[before] == c)]
            parts.append(last)
        bucket = np.concatenate([*parts, direct[bounds[c] : bounds[c + 1]]])
        out.append(bucket)
        before = bucket[bucket > 0] - 1
        before = before[~small[before] & (text[before] > c)]
        if len(before):
            by = np.argsort(text[before], kind="stable")
            before = before[by]
            chars, at = np.unique(text[before], return_index=True)
            for x, part in zip(chars.tolist(), np.split(before, at[1:]), strict=True):
                front[x].append(part)
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def common_prefixes(text: np.ndarray, order: np.ndarray, length: int) -> np.ndarray:
    """For each place in order, whether it shares `length` characters with the place before."""
    word = words(text, length + 7)
    a, b = order[:-1], order[1:]
    same = np.ones(len(a), dtype=bool)
    for skip in [*range(0, length - 6, 7), length - 7]:
        live = np.flatnonzero(same)
        same[live] = (word[a[live] + skip] == word[b[live] + skip]) & (word[a[live] + skip] & 511 > 0)
    return np.concatenate([[False], same]) if len(order) else np.zeros(0, dtype=bool)
