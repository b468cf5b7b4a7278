"""Index construction in arrays, for signature sets whose runs fit the driver.

The same steps and results as :mod:`sigsieve.plans.build`, without its shuffles: rewriting runs in
parallel on the cluster, everything after it is array work of seconds for hundreds of thousands of
signatures. Sizes are checked; larger sets go the other way.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.functions.arrow_bytes import column_bytes
from sigsieve.functions.windows import Windows, distinct, slices, spread
from sigsieve.operators import grams
from sigsieve.operators.index import Entries
from sigsieve.plans.params import SieveParams

MAX_PATTERN_BYTES = 1 << 28
#: Places that are looked at together.
PART_PLACES = 1 << 19


def counts_data(params: SieveParams) -> bool:
    return params.order == "qgram_df" or params.occurrence == "rarest"


def fits(signatures: DataFrame, params: SieveParams) -> bool:
    plain = params.policy in ("balanced", "first") and 1 <= params.b <= 3 and (params.b + params.beta <= 8 or not counts_data(params))
    return plain and (signatures.agg(F.sum(F.octet_length("pattern"))).first()[0] or 0) <= MAX_PATTERN_BYTES


class Places:
    """The places of all grams that may stand for a unit (an alternative), part by part.

    ``data``, ``at``: bytes of all runs in order of unit; ``sig``, ``alt``: the units. A part holds whole units.
    """

    def __init__(self, runs, b: int, beta: int):
        self.b, self.beta, (self.data, self.at) = b, beta, column_bytes(runs["bytes"])
        sig, alt = runs["sig_id"].to_numpy(), runs["alt_no"].to_numpy()
        first = np.r_[True, (sig[1:] != sig[:-1]) | (alt[1:] != alt[:-1])]
        self.unit, start = np.cumsum(first) - 1, np.flatnonzero(first)
        self.sig, self.alt, self.start = sig[start], alt[start].astype(np.int64), np.r_[start, len(sig)]
        self.places = np.add.reduceat(np.maximum(np.diff(self.at) - b - beta + 1, 0), start)

    def parts(self):
        """(unit, place, bytes of gram and tail) in order of unit and place; the head of a unit's longest run where no other is."""
        for a, z in slices(self.places + 1, PART_PLACES):
            lo, hi = self.start[a], self.start[z]
            at, size, unit = self.at[lo:hi], np.diff(self.at[lo : hi + 1]), self.unit[lo:hi]
            owner, nth = spread(np.maximum(size - self.b - self.beta + 1, 0))
            p = at[owner] + nth
            longest = np.lexsort((np.arange(len(size)), -size, unit))
            short = longest[np.unique(unit[longest], return_index=True)[1]]  # the first longest run of each unit
            short = short[self.places[unit[short]] == 0]
            p, owner = np.concatenate([p, at[short]]), np.concatenate([owner, short])
            yield unit[owner], p, np.minimum(self.b + self.beta, at[owner] + size[owner] - p)

    def codes(self, p: np.ndarray, n: int) -> np.ndarray:
        """n bytes (at most eight) from each place as a number."""
        out = np.zeros(len(p), np.uint64)
        for k in range(n):
            out = out << np.uint64(8) | self.data[p + k]
        return out

    def counted(self, sample: DataFrame, raw_col: str) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """By length: sorted codes of all grams with tails, and in how many sampled items each occurs."""
        from sigsieve.operators.sieve import gram_counts

        known: dict[int, np.ndarray] = {}
        for _, p, size in self.parts():
            for n in np.unique(size).tolist():
                known[n] = distinct(np.concatenate([known.get(n, np.zeros(0, np.uint64)), distinct(self.codes(p[size == n], n))]))
        spelt = [np.ascontiguousarray(c.astype(">u8")).view(np.uint8).reshape(-1, 8)[:, 8 - n :].ravel() for n, c in known.items()]
        size = np.concatenate([np.full(len(c), n) for n, c in known.items()])
        stored = Windows(np.concatenate(spelt), np.cumsum(size) - size, size)
        df, out, at = gram_counts(sample, raw_col, stored, self.b)[stored.no], {}, 0
        for n, c in known.items():
            out[n] = c, df[at : at + len(c)]
            at += len(c)
        return out


def allocate_arrays(signatures: DataFrame, params: SieveParams, profile: DataFrame | None = None, sample: DataFrame | None = None, raw_col: str = "raw") -> tuple[Sequence[tuple[int, int, int, bytes]], list[int], int, int]:
    """(entries, residual signatures, grams of the forward cover, grams kept)."""
    b = params.b
    runs = grams.signature_runs(signatures, params).toArrow().sort_by([("sig_id", "ascending"), ("alt_no", "ascending"), ("run_no", "ascending")]).combine_chunks()
    ids = signatures.where("sig_id is not null and pattern is not null").select("sig_id").toArrow()["sig_id"].to_numpy()
    residual = np.setdiff1d(ids, runs["sig_id"].to_numpy()).tolist()
    if not runs.num_rows:
        return [], residual, 0, 0
    every_place = Places(runs, b, params.beta)
    counted = every_place.counted(sample, raw_col) if counts_data(params) else {}
    freq, cost, parts = np.zeros(256**b, np.int64), np.zeros(256**b), []
    for unit, place, size in every_place.parts():
        gram = every_place.codes(place, b).astype(np.int64)
        df = np.zeros(len(place), np.int64)
        for n, (codes, items) in counted.items():
            some = np.flatnonzero(size == n)
            df[some] = items[np.searchsorted(codes, every_place.codes(place[some], n))]
        order = np.lexsort((place, df if params.occurrence == "rarest" else place, gram, unit))
        unit, gram, place, size, df = (x[order] for x in (unit, gram, place, size, df))
        best = np.r_[True, (unit[1:] != unit[:-1]) | (gram[1:] != gram[:-1])]  # one place of each gram of a unit
        unit, gram, place, size, df = (x[best] for x in (unit, gram, place, size, df))
        freq += np.bincount(gram, minlength=256**b)
        cost += np.bincount(gram, weights=df, minlength=256**b)
        parts.append([x.astype(np.int32) for x in (unit, gram)] + [place.astype(np.int64 if len(every_place.data) >> 31 else np.int32), size.astype(np.int8 if params.b + params.beta < 128 else np.int32)])
    weight = freq.astype(float)
    if params.order == "freq/tf":
        tf = profile.where(F.col("gram") < 256**b).toArrow()
        weight[tf["gram"].to_numpy()] /= 1.0 + tf["tf"].to_numpy()
    elif params.order == "qgram_df":
        weight /= 1.0 + cost
    every = np.flatnonzero(freq)
    ranked = every[np.lexsort((every, -weight[every]))]
    rank = np.full(256**b, len(ranked), np.int32)
    rank[ranked] = np.arange(len(ranked))
    cover = np.zeros(256**b, bool)
    for part in parts:
        order = np.lexsort((rank[part[1]], part[0]))
        part[:] = [x[order] for x in part]
        unit, gram = part[:2]
        start = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
        nth = np.arange(len(unit)) - np.repeat(start, np.diff(np.r_[start, len(unit)]))
        cover[gram[nth < params.gamma]] = True
    n_forward = int(cover.sum())
    for part in parts:
        some = cover[part[1]]
        part[:] = [x[some] for x in part]
    unit, gram, place, size_ = (np.concatenate(x) for x in zip(*parts, strict=True))
    parts.clear()
    if params.refine:
        has = np.bincount(unit, minlength=len(every_place.sig))
        need = np.minimum(has, params.gamma)
        by = np.argsort(rank[gram], kind="stable")
        edge = np.flatnonzero(np.r_[True, np.diff(rank[gram[by]]) != 0, True])
        for k in range(len(edge) - 2, -1, -1):
            members = unit[by[edge[k] : edge[k + 1]]]
            if (has[members] > need[members]).all():
                has[members] -= 1
                cover[gram[by[edge[k]]]] = False
        some = cover[gram]
        unit, gram, place, size_ = unit[some], gram[some], place[some], size_[some]
    start = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
    size = np.diff(np.r_[start, len(unit)])
    chosen = start.copy()  # pairs of a unit lie in order of rank
    if params.policy == "balanced":
        load = np.zeros(256**b, np.int64)
        np.add.at(load, gram[start[size == 1]], 1)
        for u in np.lexsort((np.arange(len(size)), size)):
            if size[u] > 1:
                s = start[u]
                own = gram[s : s + size[u]]
                k = int(load[own].argmin())
                load[own[k]] += 1
                chosen[u] = s + k
    unit, begin = unit[chosen], place[chosen].astype(np.int64)
    entries = Entries(every_place.sig[unit], every_place.alt[unit], gram[chosen].astype(np.int64), every_place.data, begin + b, begin + size_[chosen])
    return entries, residual, n_forward, int(cover.sum())
