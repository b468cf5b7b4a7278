"""Baseline matchers and filters: automaton, skip search, grouped DFA, trie-only, Bloom-only, brute force.

The byte-by-byte machines run over many items at once: one array operation advances all items of
a batch by a byte (or a shift), so a scan costs one gather per byte as in a compiled engine.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.functions.arrow_bytes import column_bytes
from sigsieve.functions.windows import Windows, slices, spread
from sigsieve.functions.worker_cache import Tests, kept
from sigsieve.operators.index import compile_index
from sigsieve.operators.kernel import scan
from sigsieve.operators.grams import other_run, signature_runs, unit_runs
from sigsieve.operators.verify import signature_tests, verify
from sigsieve.plans.grammar import rewrite
from sigsieve.plans.params import SieveParams


def brute(items: DataFrame, signatures: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """Every signature on every item."""
    return verify(items, signatures, "rlike", id_col, text_col)


class Automaton:
    """Multi-string automaton with banded rows, built level by level in arrays.

    A row stores only the span of bytes that a state goes on with; where it doesn't go on, its
    failure link is followed. States reach ``depth`` bytes deep at most, a longer needle is
    compared in full where its head is found. Numbers of states grow along the levels.
    """

    def __init__(self, needles: list[bytes], depth: int | None = None):
        self.data = np.frombuffer(b"".join(needles), np.uint8)
        self.at = np.concatenate([[0], np.cumsum([len(x) for x in needles])]).astype(np.int64)
        size = np.diff(self.at)
        self.depth = int(min(size.max(initial=1), depth or size.max(initial=1)))
        state, parents, bytes_, levels = np.zeros(len(size), np.int64), [], [], [1]
        for d in range(self.depth):
            own = np.flatnonzero(size > d)
            code, where = np.unique(state[own] << 8 | self.data[self.at[own] + d], return_inverse=True)
            state[own] = levels[-1] + where.ravel()
            parents.append(code >> 8)
            bytes_.append(code & 255)
            levels.append(levels[-1] + len(code))
        n = levels[-1]
        parent, byte = (np.concatenate([[0], *x]).astype(np.int64) for x in (parents, bytes_))
        self.low, self.high, self.base = np.full(n, 255, np.uint8), np.zeros(n, np.uint8), np.zeros(n, np.int64)
        if n > 1:
            np.minimum.at(self.low, parent[1:], byte[1:].astype(np.uint8))
            np.maximum.at(self.high, parent[1:], byte[1:].astype(np.uint8))
        width = np.maximum(self.high.astype(np.int64) - self.low + 1, 0)
        self.base = np.cumsum(width) - width
        self.band = np.zeros(max(int(width.sum()), 1), np.int32)
        self.band[self.base[parent[1:]] + byte[1:] - self.low[parent[1:]]] = np.arange(1, n)
        self.fail = np.zeros(n, np.int32)
        ends = np.zeros(n, bool)
        ends[state[size > 0]] = True
        self.out = np.where(ends, np.arange(n), 0).astype(np.int32)  # the state itself or the next on its way of failures that ends a needle
        for d in range(1, self.depth):
            own = np.arange(levels[d], levels[d + 1])
            self.fail[own] = self.step(self.fail[parent[own]].astype(np.int64), byte[own])
            self.out[own] = np.where(ends[own], own, self.out[self.fail[own]])
        self.whole = Windows(self.data, self.at[:-1], size)
        self.owner_order = np.argsort(self.whole.no, kind="stable")
        self.owner_at = np.searchsorted(self.whole.no[self.owner_order], np.arange(len(self.whole) + 1))
        del self.whole.no
        state, self.shape_size = np.unique(np.stack([state, size], axis=1)[size > 0], axis=0).T.copy()  # the lengths of each head's needles
        self.shape_at = np.searchsorted(state, np.arange(n + 1))

    @property
    def memory(self) -> int:
        return int(sum(x.nbytes for x in (self.band, self.low, self.high, self.base, self.fail, self.out, self.owner_order, self.owner_at, self.shape_size, self.shape_at, self.at))) + self.whole.nbytes

    def step(self, state: np.ndarray, byte: np.ndarray) -> np.ndarray:
        state, todo = state.copy(), np.arange(len(state))
        out = np.zeros(len(state), np.int64)
        while len(todo):
            s, c = state[todo], byte[todo]
            low = self.low[s]
            inside = (c >= low) & (c <= self.high[s])
            t = np.where(inside, self.band[np.where(inside, self.base[s] + c - low, 0)], 0)
            out[todo] = t
            todo = todo[(t == 0) & (s > 0)]
            state[todo] = self.fail[state[todo]]
        return out

    def run(self, raw: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int]]:
        """(item, needle) for every needle in every item. Items are cut into lanes that advance together."""
        lane = max(512, 8 * self.depth)
        size = np.diff(offsets)
        many = np.maximum(-(-size // lane), 0)
        item = np.repeat(np.arange(len(size)), many)
        begin = offsets[item] + lane * (np.arange(len(item)) - np.repeat(np.cumsum(many) - many, many))
        stop = np.minimum(begin + lane, offsets[item + 1])
        begin = np.maximum(begin - self.depth + 1, offsets[item])
        order = np.argsort(begin - stop, kind="stable")
        item, begin, length = item[order], begin[order], (stop - begin)[order]
        state, found = np.zeros(len(item), np.int64), []
        live = np.searchsorted(-length, -np.arange(int(length.max(initial=0))), "left")  # lanes longer than t
        for t, n in enumerate(live):
            state[:n] = self.step(state[:n], raw[begin[:n] + t])
            s, who = self.out[state[:n]], np.arange(n)
            who, s = who[s > 0], s[s > 0]
            while len(s):
                found.append((item[who], begin[who] + t + 1, s.astype(np.int64)))
                s = self.out[self.fail[s]]
                who, s = who[s > 0], s[s > 0]
        return self._confirm(raw, offsets, *(np.concatenate(x) for x in zip(*found, strict=True))) if found else []

    def _confirm(self, raw, offsets, item, end, state) -> list[tuple[int, int]]:
        """Needles whose heads end there: a look-up for each length that a head goes on to, however many needles share it."""
        out, lengths = set(), self.shape_at[state + 1] - self.shape_at[state]
        for at, stop in slices(lengths, 262_144):
            row, nth = spread(lengths[at:stop])
            i, size = item[at:stop][row], self.shape_size[self.shape_at[state[at:stop][row]] + nth]
            begin = end[at:stop][row] - np.minimum(size, self.depth)
            inside = begin + size <= offsets[i + 1]
            i, begin, size = i[inside], begin[inside], size[inside]
            no = self.whole.find(raw, begin, size)
            i, no = i[no >= 0], no[no >= 0]
            row, nth = spread(self.owner_at[no + 1] - self.owner_at[no])
            out.update(zip(i[row].tolist(), self.owner_order[self.owner_at[no[row]] + nth].tolist(), strict=True))
        return sorted(out)


class SkipSearch:
    """Set version of skip search: a shift table over byte pairs of the needles' first m bytes."""

    def __init__(self, needles: list[bytes]):
        self.needles = needles
        self.m = min(8, *map(len, needles)) if needles else 2
        if self.m < 2:
            raise ValueError("skip search needs needles of two bytes or more")
        self.shift = np.full(1 << 16, self.m - 1, np.int64)
        for needle in needles:
            for j in range(1, self.m):
                pair = needle[j - 1] << 8 | needle[j]
                self.shift[pair] = min(self.shift[pair], self.m - 1 - j)
        self.by_window: dict[bytes, list[int]] = {}
        for k, needle in enumerate(needles):
            self.by_window.setdefault(needle[: self.m], []).append(k)
        self.windows = np.array(sorted(int.from_bytes(w, "big") for w in self.by_window), np.uint64)
        self.skipped = 0

    def run(self, raw: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int]]:
        end = offsets[1:]
        pos, item = offsets[:-1] + self.m - 1, np.arange(len(end))
        found = set()
        while len(self.needles):
            ok = pos < end[item]
            pos, item = pos[ok], item[ok]
            if not len(pos):
                break
            s = self.shift[raw[pos - 1].astype(np.int64) << 8 | raw[pos]]
            z = np.flatnonzero(s == 0)
            if len(z):
                code = np.zeros(len(z), np.uint64)
                for k in range(self.m):
                    code = code << np.uint64(8) | raw[pos[z] - self.m + 1 + k].astype(np.uint64)
                at = np.minimum(np.searchsorted(self.windows, code), len(self.windows) - 1)
                for k in z[self.windows[at] == code]:
                    start, i = int(pos[k]) - self.m + 1, int(item[k])
                    for e in self.by_window[raw[start : start + self.m].tobytes()]:
                        n = self.needles[e]
                        if start + len(n) <= end[i] and raw[start : start + len(n)].tobytes() == n:
                            found.add((i, e))
            pos = pos + np.maximum(s, 1)
        return sorted(found)


def anchors(signatures: DataFrame, encoding: str = "utf-8") -> tuple[list[bytes], list[list[int]], list[int]]:
    """Needles that stand for signatures (longest run of each alternative), whose they are, and the rest."""
    return _anchors(signatures, encoding)[:3]


def _anchors(signatures: DataFrame, encoding: str) -> tuple[list[bytes], list[list[int]], list[int], dict[int, bytes]]:
    """The same, and the next longest run of signatures of one alternative with several."""
    runs = signature_runs(signatures, SieveParams(b=2, beta=0, encoding=encoding)).toArrow().sort_by([("sig_id", "ascending"), ("alt_no", "ascending"), ("run_no", "ascending")])
    owners: dict[bytes, list[int]] = {}
    also: dict[int, bytes] = {}
    for sig, alternatives in unit_runs(runs):
        for own in alternatives.values():
            had = owners.setdefault(max(own, key=len), [])
            if not had or had[-1] != sig:
                had.append(sig)
        if len(alternatives) == 1 and (more := other_run(own, max(own, key=len))):
            also[sig] = more
    ids = signatures.where("sig_id is not null and pattern is not null").select("sig_id").toArrow()["sig_id"].to_numpy()
    return list(owners), list(owners.values()), np.setdiff1d(ids, runs["sig_id"].to_numpy()).tolist(), also


def string_engine(items: DataFrame, signatures: DataFrame, method: str = "automaton", depth: int = 8, raw_col: str | None = None) -> Callable[[pa.Array, pa.Array], pa.Array]:
    """Function of scanned column and text: lists of sig_id, by an automaton or skip search over anchors, then one test per anchored pair.

    Before the test, the next longest run of a signature has to be in the item too.
    """
    binary = raw_col is not None and items.schema[raw_col].dataType.typeName() == "binary"
    needles, owners, rest, also = _anchors(signatures, "latin-1" if binary else "utf-8")
    machine = Automaton(needles, depth) if method == "automaton" else SkipSearch(needles)
    owned, at = np.array([s for o in owners for s in o], np.int64), np.concatenate([[0], np.cumsum([len(o) for o in owners])]).astype(np.int64)
    del needles, owners
    shared, token = items.sparkSession.sparkContext.broadcast((machine, owned, at, rest, signature_tests(signatures, also))), uuid.uuid4().hex
    del also

    def run(scanned: pa.Array, text: pa.Array) -> pa.Array:
        machine, owned, at, rest, rows = shared.value
        test = kept(token, lambda: Tests(rows))
        raw, offsets = column_bytes(scanned)
        own = [set(rest) for _ in range(len(text))]
        for i, e in machine.run(raw, offsets):
            own[i].update(owned[at[e] : at[e + 1]].tolist())
        return pa.array([test.all_of(sorted(o), text[i].as_py(), raw[offsets[i] : offsets[i + 1]].tobytes()) if o else [] for i, o in enumerate(own)], pa.list_(pa.int64()))

    return run


def string_match(items: DataFrame, signatures: DataFrame, method: str = "automaton", id_col: str = "item_id", text_col: str = "text", depth: int = 8, raw_col: str | None = None) -> DataFrame:
    """(id, sig_id) by an automaton or skip search."""
    run = F.arrow_udf(string_engine(items, signatures, method, depth, raw_col), T.ArrayType(T.LongType()))
    return items.select(id_col, F.explode(run(F.col(raw_col or text_col), F.col(text_col))).alias("sig_id"))


class LazyDfa:
    """Subset construction on demand over literals, one set of needles: states appear as items ask."""

    def __init__(self, needles: list[bytes]):
        self.needles = needles
        self.states: dict[frozenset, int] = {frozenset(): 0}
        self.sets = [frozenset()]
        self.moves: list[dict[int, int]] = [{}]
        self.accept: list[tuple[int, ...]] = [()]

    def move(self, s: int, c: int) -> int:
        t = self.moves[s].get(c)
        if t is None:
            own = {(k, p + 1) for k, p in self.sets[s] if p < len(self.needles[k]) and self.needles[k][p] == c}
            own |= {(k, 1) for k, n in enumerate(self.needles) if n[0] == c}
            key = frozenset(own)
            t = self.states.get(key)
            if t is None:
                t = self.states[key] = len(self.sets)
                self.sets.append(key)
                self.moves.append({})
                self.accept.append(tuple(k for k, p in key if p == len(self.needles[k])))
            self.moves[s][c] = t
        return t

    def run(self, data: bytes) -> set[int]:
        s, out = 0, set()
        for c in data:
            s = self.move(s, c)
            out.update(self.accept[s])
        return out


def grouped_dfa(items: DataFrame, signatures: DataFrame, group_of_signature: dict[int, str], group_col: str, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(id, sig_id) for literal signatures, each tried only on items of its traffic class.

    Each task builds the DFA of a class as far as its items need it.
    """
    found = signatures.select("sig_id", "pattern", "dialect", "flags").collect()
    if any(r.dialect != "literal" or r.flags for r in found):
        raise ValueError("this engine takes literal signatures only")
    rows = [(r.sig_id, r.pattern.encode(), group_of_signature[r.sig_id]) for r in found]
    groups: dict[str, list] = {}
    for s, p, g in rows:
        groups.setdefault(g, []).append((s, p))
    shared = items.sparkSession.sparkContext.broadcast(groups)

    @F.arrow_udf(T.ArrayType(T.LongType()))
    def run(text: pa.Array, group: pa.Array) -> pa.Array:
        machines = {g: ([s for s, _ in own], LazyDfa([p for _, p in own])) for g, own in shared.value.items()}
        out = []
        for t, g in zip(text.to_pylist(), group.to_pylist(), strict=True):
            if t is None or g not in machines:
                out.append([])
            else:
                ids, dfa = machines[g]
                out.append(sorted(ids[k] for k in dfa.run(t.encode())))
        return pa.array(out, pa.list_(pa.int64()))

    return items.select(id_col, F.explode(run(F.col(text_col), F.col(group_col))).alias("sig_id"))


def q_gram_entries(signatures: DataFrame, q: int) -> list[bytes]:
    """The head of each alternative's longest run, ``q`` bytes at most."""
    out = set()
    for r in signatures.select("pattern", "dialect", "flags").collect():
        for runs in rewrite(r.pattern, r.dialect, r.flags or "", 1, max(q - 1, 0)):
            out.add(max(runs, key=len)[:q])
    return sorted(out)


def trie_filter(items: DataFrame, signatures: DataFrame, q: int = 8, raw_col: str = "text") -> DataFrame:
    """Adds ``is_candidate`` by q-grams alone in an exact trie (sorted arrays by length)."""
    by_len: dict[int, list[int]] = {}
    for g in q_gram_entries(signatures, min(q, 8)):
        by_len.setdefault(len(g), []).append(int.from_bytes(g, "big"))
    shared = items.sparkSession.sparkContext.broadcast({n: np.array(sorted(v), np.uint64) for n, v in by_len.items()})

    @F.arrow_udf(T.BooleanType())
    def run(text: pa.Array) -> pa.Array:
        raw, offsets = column_bytes(text)
        hit = np.zeros(len(text), bool)
        for n, grams in shared.value.items():
            for s in range(0, len(raw) - n + 1, 1 << 18):
                m = min(1 << 18, len(raw) - n + 1 - s)
                code = np.zeros(m, np.uint64)
                for k in range(n):
                    code = code << np.uint64(8) | raw[s + k : s + k + m].astype(np.uint64)
                at = np.minimum(np.searchsorted(grams, code), len(grams) - 1)
                p = np.flatnonzero(grams[at] == code) + s
                i = np.searchsorted(offsets, p, "right") - 1
                hit[i[p + n <= offsets[i + 1]]] = True
        return pa.array(hit)

    return items.withColumn("is_candidate", run(F.col(raw_col)))


def trie_memory(signatures: DataFrame, q: int) -> int:
    """Bytes of a pointer trie over the q-grams: a 256-entry node per distinct prefix."""
    grams = q_gram_entries(signatures, q)
    return len({g[:k] for g in grams for k in range(len(g))}) * 256 * 4


def bloom_filter(items: DataFrame, signatures: DataFrame, q: int = 8, bits: int = 1 << 20, hashes: tuple[str, ...] = ("xor_shift", "rs"), raw_col: str = "text") -> DataFrame:
    """Adds ``is_candidate`` by one Bloom filter over q-grams: the index without its trie."""
    entries = [(k, 0, 0, g) for k, g in enumerate(q_gram_entries(signatures, q))]
    idx = compile_index(entries, SieveParams(b=0, beta=q, bloom_bits=bits, hashes=hashes, max_load=None))
    shared = items.sparkSession.sparkContext.broadcast(idx)

    @F.arrow_udf(T.BooleanType())
    def run(text: pa.Array) -> pa.Array:
        raw, offsets = column_bytes(text)
        return pa.array(scan(shared.value, raw, offsets))

    return items.withColumn("is_candidate", run(F.col(raw_col)))
