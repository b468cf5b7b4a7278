"""The scan kernel: a batch of items against a compiled index, vectorised by position."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from sigsieve.functions.hashing import hash_columns
from sigsieve.operators.index import CompiledIndex

BLOCK = 1 << 18


@dataclass
class Counters:
    """What a scan did: positions looked up, leaves reached, filter reads by level, list reads, hits;
    of the hits in filters, where stored grams are given, those stored and those by collision."""

    positions: int = 0
    leaf_reaches: int = 0
    level1: int = 0
    level2: int = 0
    lists: int = 0
    hits: int = 0
    stored: int = 0
    collisions: int = 0


@dataclass
class Hits:
    position: list = field(default_factory=list)
    item: list = field(default_factory=list)
    leaf: list = field(default_factory=list)
    in_list: list = field(default_factory=list)


def _filter_pass(idx: CompiledIndex, filters: np.ndarray, tails: np.ndarray, count: Counters) -> np.ndarray:
    """Which tails pass their filters: each hash level is computed for survivors of the last only."""
    alive = np.arange(len(filters))
    mask = np.uint32(idx.params.bloom_bits - 1)
    for level, name in enumerate(idx.params.hashes):
        if level == 0:
            count.level1 += len(alive)
        else:
            count.level2 += len(alive)
        h = hash_columns(name, tails[alive]) & mask
        word = idx.bits[filters[alive], h >> np.uint32(6)]
        alive = alive[((word >> (h & np.uint32(63)).astype(np.uint64)) & np.uint64(1)).astype(bool)]
        if not len(alive):
            break
    return alive


def scan(idx: CompiledIndex, raw: np.ndarray, offsets: np.ndarray, count: Counters | None = None, hits: Hits | None = None, stored: np.ndarray | None = None) -> np.ndarray:
    """True for every item (raw[offsets[i]:offsets[i+1]]) in which an indexed gram and tail occur.

    Positions whose gram or tail would cross an item's end don't count. An item is dropped from
    later blocks once it has a hit, unless ``hits`` asks for all.
    """
    n = len(offsets) - 1
    found = np.zeros(n, bool)
    count = count if count is not None else Counters()
    b, beta, total = idx.params.b, idx.params.beta, len(raw)
    if total == 0 or not len(idx.grams):
        return found
    if idx.symbols is not None:
        raw = idx.symbols[raw]
    has_filter, has_short = idx.filter_of >= 0, np.diff(idx.short_at) > 0
    split = idx.split_of >= 0
    for start in range(0, total, BLOCK):
        stop = min(start + BLOCK, total - max(b, 1) + 1)
        if stop <= start:
            break
        m = stop - start
        if hits is None:
            first, last = np.searchsorted(offsets, start, "right") - 1, np.searchsorted(offsets, stop - 1, "right") - 1
            if found[first : last + 1].all():
                continue
        count.positions += m
        if idx.classes:  # bytes of a class in each place: a superset of the grams, by table look-ups of whole blocks
            block = raw[start : stop + b - 1].tobytes()
            mask = np.frombuffer(block.translate(idx.classes[0]), np.uint8)[:m]
            for k in range(1, b):
                mask = mask & np.frombuffer(block.translate(idx.classes[k]), np.uint8)[k : k + m]
            at = np.flatnonzero(mask)
        else:
            at = np.arange(m)
        key = np.zeros(len(at), np.int64)
        for k in range(b):
            key = (key << 8) | (raw[start + k + at] if idx.classes else raw[start + k : stop + k])
        if idx.leaf_of is not None:
            leaf = idx.leaf_of[key]
            some = np.flatnonzero(leaf >= 0)
            at, leaf = at[some], leaf[some]
        else:
            place = np.minimum(np.searchsorted(idx.grams, key), len(idx.grams) - 1)
            some = np.flatnonzero(idx.grams[place] == key)
            at, leaf = at[some], idx.gram_leaf[place[some]]
        if not len(at):
            continue
        at = at + start
        item = np.searchsorted(offsets, at, "right") - 1
        end = offsets[item + 1]
        ok = at + b <= end
        if hits is None:
            ok &= ~found[item]
        at, leaf, item, end = at[ok], leaf[ok], item[ok], end[ok]
        count.leaf_reaches += len(at)
        for depth in (0, 1):
            width, base = beta - depth, at + b + depth
            if width > 0:
                sel = np.flatnonzero(has_filter[leaf] & (base + width <= end))
                if len(sel):
                    tails = raw[base[sel, None] + np.arange(width)]
                    sel = sel[_filter_pass(idx, idx.filter_of[leaf[sel]], tails, count)]
                    if stored is not None and len(sel):
                        code = np.zeros(len(sel), np.uint64)
                        for k in range(b + beta):
                            code = code << np.uint64(8) | raw[at[sel] + k].astype(np.uint64)
                        real = int((stored[np.minimum(np.searchsorted(stored, code), len(stored) - 1)] == code).sum())
                        count.stored += real
                        count.collisions += len(sel) - real
                    _record(found, hits, count, at[sel], item[sel], leaf[sel], False)
            sel = np.flatnonzero(has_short[leaf])
            if len(sel):
                sel = sel[_list_pass(idx, raw, leaf[sel], base[sel], end[sel], count)]
                _record(found, hits, count, at[sel], item[sel], leaf[sel], True)
            if depth or not split.any():
                break
            sel = np.flatnonzero(split[leaf] & (base < end))
            child = idx.child_of[idx.split_of[leaf[sel]], raw[base[sel]]]
            sel, leaf_ = sel[child >= 0], child[child >= 0]
            at, item, end, leaf = at[sel], item[sel], end[sel], leaf_
            if not len(at):
                break
    return found


def _record(found, hits, count, at, item, leaf, in_list) -> None:
    if len(at):
        found[item] = True
        count.hits += len(at)
        if hits is not None:
            hits.position.append(at)
            hits.item.append(item)
            hits.leaf.append(leaf)
            hits.in_list.append(np.full(len(at), in_list))


def _list_pass(idx: CompiledIndex, raw, leaf, base, end, count) -> np.ndarray:
    """Which of the places are followed by one of their leaf's short tails."""
    sizes = (idx.short_at[leaf + 1] - idx.short_at[leaf]).astype(np.int64)
    which = np.repeat(np.arange(len(leaf)), sizes)
    entry = np.repeat(idx.short_at[leaf], sizes) + np.arange(len(which)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    count.lists += len(which)
    size = idx.short_len[entry]
    ok = base[which] + size <= end[which]
    for k in range(idx.short_bytes.shape[1]):
        inside = ok & (k < size)
        p = np.flatnonzero(inside)
        if not len(p):
            break
        ok[p] = raw[base[which[p]] + k] == idx.short_bytes[entry[p], k]
    return np.unique(which[ok])
