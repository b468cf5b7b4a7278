"""The compiled index: a dense trie level, small Bloom filters, lists of short tails, split leaves.

Everything is a numpy array, so the index is broadcast once and shared as is: ``leaf_of`` maps a
gram to a leaf (or none), ``bits`` is a matrix of filters, short tails are lists in CSR form and
``child_of`` maps a split leaf and a byte to the leaf that takes the rest of the tail.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np

from sigsieve.functions.hashing import hash_columns
from sigsieve.functions.windows import spread
from sigsieve.plans.params import SieveParams


class Entries(Sequence):
    """(sig_id, alt_no, gram, tail) of many alternatives in arrays; reads like a list of tuples."""

    def __init__(self, sig: np.ndarray, alt: np.ndarray, gram: np.ndarray, data: np.ndarray, begin: np.ndarray, end: np.ndarray):
        size = np.maximum(end - begin, 0)
        row, nth = spread(size)
        self.sig, self.alt, self.gram, self.tails, self.at = sig, alt, gram, data[begin[row] + nth].tobytes(), np.concatenate([[0], np.cumsum(size)])

    def __len__(self) -> int:
        return len(self.sig)

    def __getitem__(self, k):
        if isinstance(k, slice):
            return [self[j] for j in range(*k.indices(len(self)))]
        k = range(len(self))[k]
        return int(self.sig[k]), int(self.alt[k]), int(self.gram[k]), self.tails[self.at[k] : self.at[k + 1]]

    def __iter__(self):
        for a in range(0, len(self), 65_536):
            z = min(a + 65_536, len(self))
            at = self.at[a : z + 1].tolist()
            yield from zip(self.sig[a:z].tolist(), self.alt[a:z].tolist(), self.gram[a:z].tolist(), [self.tails[x:y] for x, y in zip(at, at[1:], strict=False)], strict=True)

    def __eq__(self, other) -> bool:
        return len(self) == len(other) and all(x == y for x, y in zip(self, other, strict=True))


@dataclass
class CompiledIndex:
    params: SieveParams
    grams: np.ndarray  # sorted grams with a leaf
    leaf_of: np.ndarray | None  # dense table for b <= 3
    gram_leaf: np.ndarray  # leaf of each sorted gram
    bits: np.ndarray  # uint64, filters x words
    filter_of: np.ndarray  # leaf -> filter or -1
    short_at: np.ndarray  # CSR over leaves
    short_len: np.ndarray
    short_bytes: np.ndarray  # matrix, padded
    split_of: np.ndarray  # leaf -> split number or -1
    child_of: np.ndarray  # split x 256 -> leaf or -1
    load: np.ndarray  # tails per leaf
    entries: Sequence[tuple[int, int, int, bytes]] = field(default_factory=list)  # sig, alt, gram, tail
    symbols: np.ndarray | None = None
    version: int = 1
    residual: tuple[int, ...] = ()
    classes: list[bytes] = field(default_factory=list)

    @property
    def n_leaves(self) -> int:
        return len(self.filter_of)

    def stored(self) -> np.ndarray | None:
        """All grams with whole tails as sorted numbers, to tell collisions; None above eight bytes."""
        b, beta = self.params.b, self.params.beta
        if not 0 < b + beta <= 8:
            return None
        return np.unique(np.array([g << (8 * beta) | int.from_bytes(t, "big") for _, _, g, t in self.entries if len(t) == beta] or [0], np.uint64))

    def memory(self) -> dict[str, int]:
        """Bytes: sparse nodes (256-entry arrays of the used prefixes), the dense table, filters and lists."""
        b = self.params.b
        nodes = sum(len(np.unique(self.grams >> np.int64(8 * (b - k)))) for k in range(b)) * 256 * 4
        return {"nodes": nodes, "dense_table": 0 if self.leaf_of is None else self.leaf_of.nbytes, "filters": self.bits.nbytes, "lists": int(self.short_bytes.nbytes + self.short_len.nbytes + self.short_at.nbytes), "children": self.child_of.nbytes}


def map_symbols(tail: bytes, symbols: np.ndarray | None) -> bytes:
    return tail if symbols is None else bytes(int(symbols[c]) for c in tail)


def fill_filter(tails: list[bytes], params: SieveParams) -> np.ndarray:
    words = np.zeros(params.bloom_bits // 64, np.uint64)
    matrix = np.frombuffer(b"".join(tails), np.uint8).reshape(len(tails), -1)
    for name in params.hashes:
        h = hash_columns(name, matrix) & np.uint32(params.bloom_bits - 1)
        np.bitwise_or.at(words, h >> np.uint32(6), np.uint64(1) << (h & np.uint32(63)).astype(np.uint64))
    return words


def byte_classes(grams: np.ndarray, b: int) -> list[bytes]:
    """A table of eight classes for each byte of a gram: bytes share a class where some gram has them.

    Grams are dealt to the classes in order, so that neighbours share first bytes. None if the
    classes would let too much through to be worth a look.
    """
    if not 1 <= b <= 3 or not len(grams):
        return []
    tables = np.zeros((b, 256), np.uint8)
    bit = (np.uint8(1) << (np.arange(len(grams)) * 8 // len(grams)).astype(np.uint8)).astype(np.uint8)
    for k in range(b):
        np.bitwise_or.at(tables[k], (grams >> (8 * (b - 1 - k))) & 255, bit)
    share = 1.0 if b == 1 else float((tables[-2][:, None] & tables[-1][None, :] > 0).mean())
    return [t.tobytes() for t in tables] if b == 1 or share < 0.3 else []


def compile_index(entries: Sequence[tuple[int, int, int, bytes]], params: SieveParams, residual=(), version: int = 1) -> CompiledIndex:
    """Fills leaves from (sig_id, alt_no, gram, tail) and lays them out.

    Tails of ``beta`` bytes go to the leaf's filter, shorter ones to its list. A leaf with more
    than the split threshold hands every tail but empty ones to a child chosen by its first byte,
    where the rest is hashed (one byte fewer) or listed.
    """
    by_gram = defaultdict(list)
    for _, _, gram, tail in entries:
        by_gram[gram].append(tail)
    grams = np.array(sorted(by_gram), np.int64)
    filters, filter_of, shorts, split_of, children, load = [], [], [], [], [], []

    def leaf(tails: list[bytes], full: int, may_split: bool) -> int:
        me = len(filter_of)
        filter_of.append(-1)
        split_of.append(-1)
        shorts.append([])
        load.append(len(tails))
        if may_split and params.split_at is not None and len(tails) > params.split_at and full > 0:
            row = np.full(256, -1, np.int32)
            split_of[me] = len(children)
            children.append(row)
            shorts[me] = [b""] if b"" in tails else []
            own = defaultdict(list)
            for t in tails:
                if t:
                    own[t[0]].append(t[1:])
            for c in sorted(own):
                row[c] = leaf(own[c], full - 1, False)
            return me
        whole = sorted({t for t in tails if len(t) == full and full > 0})
        if whole:
            filter_of[me] = len(filters)
            filters.append(fill_filter(whole, params))
        shorts[me] = sorted({t for t in tails if len(t) < full or full == 0})
        return me

    gram_leaf = np.array([leaf(by_gram[int(g)], params.beta, True) for g in grams], np.int32)
    flat = [t for own in shorts for t in own]
    width = max(map(len, flat), default=0)
    short_bytes = np.zeros((len(flat), width), np.uint8)
    for k, t in enumerate(flat):
        short_bytes[k, : len(t)] = np.frombuffer(t, np.uint8)
    leaf_of = None
    if params.b <= 3:
        leaf_of = np.full(256**params.b, -1, np.int32)
        leaf_of[grams] = gram_leaf
    return CompiledIndex(
        params, grams, leaf_of, gram_leaf, np.array(filters, np.uint64).reshape(len(filters), params.bloom_bits // 64), np.array(filter_of, np.int32).reshape(-1),
        np.concatenate([[0], np.cumsum([len(s) for s in shorts])]).astype(np.int64), np.array([len(t) for t in flat], np.int64), short_bytes,
        np.array(split_of, np.int32).reshape(-1), np.array(children, np.int32).reshape(-1, 256), np.array(load, np.int64), entries if isinstance(entries, Entries) else list(entries),
        None if params.alphabet_map is None else np.array(params.alphabet_map, np.uint8), version, tuple(residual), byte_classes(grams, params.b),
    )
