"""Exact look-up of many byte strings at given places of a text, in arrays."""

from __future__ import annotations

import numpy as np

PRIME = np.uint64(0x100000001B3)
#: Places that are looked up together.
BLOCK = 1 << 18


def spread(many: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For so many copies of each row: the row of each copy, and its number among the row's."""
    row = np.repeat(np.arange(len(many)), many)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)


def distinct(x: np.ndarray) -> np.ndarray:
    """The distinct numbers, sorted: by sorting, which takes a fraction of the time of np.unique's hash table."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


def slices(many: np.ndarray, limit: int):
    """Runs of rows with at most ``limit`` copies together (a larger row is a run of its own)."""
    ends, at = np.cumsum(many), 0
    while at < len(many):
        done = ends[at - 1] if at else 0
        stop = max(int(np.searchsorted(ends, done + limit, "right")), at + 1)
        yield at, stop
        at = stop


def _live(size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by falling size, and how many are longer than 0, 1, 2, ..."""
    order = np.argsort(-size, kind="stable")
    return order, np.searchsorted(-size[order], -np.arange(int(size.max(initial=0))), "left")


def _first(size, seed: int):
    return (size + np.uint64(seed << 32)) * np.uint64(0x9E3779B97F4A7C15)


def window_hash(raw: np.ndarray, begin: np.ndarray, size: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of raw[begin:begin + size] for each pair."""
    order, live = _live(size)
    begin, h = begin[order], _first(size[order].astype(np.uint64), seed)
    for k, n in enumerate(live):
        h[:n] = (h[:n] ^ raw[begin[:n] + k]) * PRIME
    out = np.empty(len(h), np.uint64)
    out[order] = h ^ (h >> np.uint64(29))
    return out


def same_bytes(a: np.ndarray, at_a: np.ndarray, b: np.ndarray, at_b: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether a[at_a:at_a + size] equals b[at_b:at_b + size], for each row."""
    order, live = _live(size)
    at_a, at_b = at_a[order], at_b[order]
    ok = np.ones(len(size), bool)
    for k, n in enumerate(live):
        ok[:n] &= a[at_a[:n] + k] == b[at_b[:n] + k]
    out = np.empty(len(ok), bool)
    out[order] = ok
    return out


class Windows:
    """Distinct byte strings of data[begin:begin + size], numbered; ``no``: the number of each given one."""

    def __init__(self, data: np.ndarray, begin: np.ndarray, size: np.ndarray):
        self.seed = 0
        while True:  # until no two different strings share a hash
            self.hashes, first, no = np.unique(window_hash(data, begin, size, self.seed), return_index=True, return_inverse=True)
            self.no = no.ravel()
            if (size == size[first][self.no]).all() and same_bytes(data, begin, data, begin[first][self.no], size).all():
                break
            self.seed += 1
        self.data, self.begin, self.size = data, begin[first].astype(np.int64), size[first].astype(np.int64)

    def __len__(self) -> int:
        return len(self.hashes)

    @property
    def nbytes(self) -> int:
        return int(self.hashes.nbytes + self.data.nbytes + self.begin.nbytes + self.size.nbytes)

    def find(self, raw: np.ndarray, begin: np.ndarray, size: np.ndarray) -> np.ndarray:
        """The number of the string that raw[begin:begin + size] is, or -1."""
        out = np.full(len(begin), -1, np.int64)
        if not len(self.hashes) or not len(begin):
            return out
        h = window_hash(raw, begin, size, self.seed)
        at = np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)
        some = np.flatnonzero((self.hashes[at] == h) & (self.size[at] == size))
        some = some[same_bytes(raw, begin[some], self.data, self.begin[at[some]], size[some])]
        out[some] = at[some]
        return out

    def table(self) -> tuple[np.ndarray, np.ndarray]:
        """By the last bits of a hash: one string that has them (or -1), and whether there is one."""
        bits = max(10, (8 * len(self)).bit_length())
        one = np.full(1 << bits, -1, np.int32)
        one[(self.hashes & np.uint64(len(one) - 1)).astype(np.int64)] = np.arange(len(self))
        return one, one >= 0

    def everywhere(self, raw: np.ndarray, n: int, table: tuple[np.ndarray, np.ndarray]):
        """(places, numbers), block by block, of all the strings of n bytes in a text: the hash of every place
        is computed at once, and its last bits tell where to look further."""
        one, some = table
        last, total = np.uint64(len(one) - 1), len(raw) - n + 1
        for start in range(0, total, BLOCK):
            m = min(BLOCK, total - start)
            h = np.full(m, _first(np.full(1, n, np.uint64), self.seed)[0])
            for k in range(n):
                h ^= raw[start + k : start + k + m]
                h *= PRIME
            h ^= h >> np.uint64(29)
            slot = (h & last).view(np.int64)
            at = np.flatnonzero(some[slot])
            h, no = h[at], one[slot[at]].astype(np.int64)
            other = np.flatnonzero(self.hashes[no] != h)  # slots that several share
            no[other] = np.minimum(np.searchsorted(self.hashes, h[other]), len(self) - 1)
            ok = (self.hashes[no] == h) & (self.size[no] == n)
            at, no = at[ok] + start, no[ok]
            same, begin = np.ones(len(at), bool), self.begin[no]
            for k in range(n):
                same &= raw[at + k] == self.data[begin + k]
            yield at[same], no[same]
