"""Word shingles as 64-bit hashes, vectorised: the words of bytes.split, ASCII letters lower-cased."""

from __future__ import annotations

import numpy as np
import xxhash

_C = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93], dtype=np.uint64)
_MEMO_MAX = 100_000


class _Memo(dict):
    """Word hashes of this worker; bounded, as the words of a corpus are not."""

    def __missing__(self, w: bytes) -> int:
        if len(self) >= _MEMO_MAX:
            self.clear()
        h = self[w] = xxhash.xxh3_64_intdigest(w)
        return h


_memo = _Memo()


def mix64(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_hashes(text: str | None, k: int) -> np.ndarray:
    """Sorted distinct hashes of the k-word shingles; the whole sequence as one where it has fewer words; empty for none."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return np.empty(0, dtype=np.uint64)
    h = np.fromiter(map(_memo.__getitem__, words), dtype=np.uint64, count=n)
    if n < k:
        out = np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=n)], dtype=np.uint64)
        return out
    acc = np.zeros(n - k + 1, dtype=np.uint64)
    for j in range(k):
        acc = mix64(acc + h[j : n - k + 1 + j] * _C[j % 5] + np.uint64(j + 1))
    return np.unique(acc)
