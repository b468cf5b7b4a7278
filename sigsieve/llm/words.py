"""Vectorised word and shingle hashing over Arrow string batches.

Everything works on UTF-8 bytes: word separators and the folded letters A-Z are
ASCII, so no decoding is needed. A batch is processed in runs of a few MB; one
longer text is cut at word boundaries, so memory stays bounded by its longest word.
"""

from __future__ import annotations

import numpy as np

from sigsieve.llm.common import SPACE_BYTES, byte_groups, random_table, splitmix

RUN_BYTES = 1 << 20
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base), np.uint64)
    out[:1] = 1
    with np.errstate(over="ignore"):
        return np.multiply.accumulate(out)


class WordHasher:
    """64-bit hashes of the words of a run of texts.

    A word is a maximal run of bytes of one class; class 0 separates. By default there is
    one class, of all that isn't white space; ``symbols`` sets ASCII punctuation apart.
    """

    def __init__(self, seed: int = 1, fold_case: bool = True, symbols: bool = False):
        self.values = random_table(256, seed)
        if fold_case:
            self.values[65:91] = self.values[97:123]
        self.is_space = np.zeros(256, bool)
        self.is_space[list(SPACE_BYTES)] = True
        self.kind = (~self.is_space).astype(np.uint8)
        if symbols:
            plain = np.array([c < 128 and not chr(c).isalnum() for c in range(256)])
            self.kind[plain & ~self.is_space] = 2
        self.up = self.down = np.zeros(0, np.uint64)

    def _hash_run(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Word hashes in order and the number of words before each text's start."""
        n = len(raw)
        if n == 0:
            return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
        if len(self.up) < n + 1:
            self.up, self.down = _powers(BASE, n + 1), _powers(INVERSE, n + 1)
        kind = self.kind[raw]
        first = np.zeros(n + 1, bool)
        first[offsets] = True
        change = first[1:n] | (kind[1:] != kind[:-1])
        starts = kind > 0
        last = starts.copy()
        starts[1:] &= change
        last[:-1] &= change
        begin, end = np.flatnonzero(starts), np.flatnonzero(last) + 1
        with np.errstate(over="ignore"):
            sums = np.empty(n + 1, np.uint64)
            sums[0] = 0
            np.cumsum(self.values[raw] * self.up[:n], out=sums[1:])
            hashed = splitmix((sums[end] - sums[begin]) * self.down[begin] + (end - begin).astype(np.uint64))
        return hashed, np.searchsorted(begin, offsets)

    def runs(self, raw: np.ndarray, offsets: np.ndarray, limit: int = RUN_BYTES):
        """Yields (first row, last row, word hashes, word offsets) for runs of whole texts."""
        for i, j in byte_groups(offsets, limit):
            low, high = offsets[i], offsets[j]
            if high - low <= 2 * limit:
                hashed, at = self._hash_run(raw[low:high], offsets[i : j + 1] - low)
                yield i, j, hashed, at
                continue
            pieces, p = [], low  # one long text
            while p < high:
                q = min(p + limit, high)
                if q < high and not self.is_space[raw[q - 1]]:
                    step = 4096
                    while q < high:
                        gap = np.flatnonzero(self.is_space[raw[q : min(q + step, high)]])
                        if len(gap):
                            q += int(gap[0])
                            break
                        q = min(q + step, high)
                pieces.append(self._hash_run(raw[p:q], np.array([0, q - p]))[0])
                p = q
            hashed = np.concatenate(pieces)
            yield i, j, hashed, np.array([0, len(hashed)], np.int64)


MULTIPLIERS = random_table(64, 77) | np.uint64(1)


def shingle_sets(hashed: np.ndarray, at: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingles of every text of a run, and their offsets.

    A text of fewer than ``width`` words has its whole sequence as one shingle,
    one without words has none.
    """
    n = len(hashed)
    sets, sizes = [], np.zeros(len(at) - 1, np.int64)
    with np.errstate(over="ignore"):
        mixed = np.zeros(max(n - width + 1, 0), np.uint64)
        for k in range(width):
            mixed += hashed[k : k + len(mixed)] * MULTIPLIERS[k]
        mixed = splitmix(mixed)
        for d in range(len(at) - 1):
            a, b = at[d], at[d + 1]
            if b - a >= width:
                own = np.unique(mixed[a : b - width + 1])
            elif b > a:
                own = splitmix(np.sum(hashed[a:b] * MULTIPLIERS[: b - a], dtype=np.uint64, keepdims=True) + np.uint64(b - a))
            else:
                continue
            sets.append(own)
            sizes[d] = len(own)
    out = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    return out, np.concatenate([[0], np.cumsum(sizes)])
