"""Covers: small sets of grams that represent every signature.

The forward greedy pass keeps a gram when it is the first, in rank order, to represent some
signature still uncovered. With static ranks that is a closed form: the cover is the set of
every signature's ``gamma`` best-ranked grams. So no iteration and no driver work is needed.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

UNIT = ("sig_id", "alt_no")


def cover_forward(rs: DataFrame, rank: DataFrame, gamma: int = 1) -> DataFrame:
    """(gram, freq, rank) of the forward cover."""
    pairs = rs.select(*UNIT, "gram").distinct().join(rank, "gram")
    best = pairs.withColumn("own", F.row_number().over(Window.partitionBy(*UNIT).orderBy("rank"))).where(F.col("own") <= gamma)
    return best.select("gram", "freq", "rank").distinct()


def cover_pairs(rs: DataFrame, cover: DataFrame) -> DataFrame:
    """(sig_id, alt_no, gram, rank): candidates of every alternative within a cover."""
    return rs.select(*UNIT, "gram").distinct().join(F.broadcast(cover.select("gram", "rank")) if _bounded(cover) else cover.select("gram", "rank"), "gram")


def _bounded(cover: DataFrame) -> bool:
    """Covers derive from at most 256**b grams; larger ones are left to the planner."""
    return cover.limit(65_537).count() <= 65_536


def refine(pairs: list[tuple[int, int]], order: list[int], gamma: int = 1) -> list[int]:
    """Backward pass over (unit, gram) pairs: drops each gram that no unit needs.

    ``order`` lists the cover from the first pick on; grams are tried from the last. A unit
    needs min(gamma, its grams in the cover).
    """
    members, has = defaultdict(list), defaultdict(int)
    for unit, gram in pairs:
        members[gram].append(unit)
        has[unit] += 1
    need = {u: min(gamma, n) for u, n in has.items()}
    kept = []
    for gram in reversed(order):
        if all(has[u] > need[u] for u in members[gram]):
            for u in members[gram]:
                has[u] -= 1
        else:
            kept.append(gram)
    return kept[::-1]


def residual_greedy(pairs: list[tuple[int, int]]) -> list[int]:
    """The classical greedy that ranks anew after each pick, for comparison."""
    members = defaultdict(set)
    for unit, gram in pairs:
        members[gram].add(unit)
    heap = [(-len(m), g) for g, m in members.items()]
    heapq.heapify(heap)
    done, out = set(), []
    while heap:
        n, gram = heapq.heappop(heap)
        now = len(members[gram] - done)
        if not now:
            continue
        if now < -n:
            heapq.heappush(heap, (-now, gram))
            continue
        done |= members[gram]
        out.append(gram)
    return out


def exact_cover(pairs: list[tuple[int, int]]) -> list[int]:
    """A cover of least size, by trying all subsets: for tests on tiny inputs."""
    members = defaultdict(set)
    for unit, gram in pairs:
        members[gram].add(unit)
    units = {u for u, _ in pairs}
    for k in range(len(members) + 1):
        for chosen in combinations(sorted(members), k):
            if set().union(*(members[g] for g in chosen)) >= units:
                return list(chosen)
    return sorted(members)


def sequential_greedy(pairs: list[tuple[int, int]], order: list[int], gamma: int = 1) -> list[int]:
    """The forward pass gram by gram: what the closed form is tested against."""
    members, has, total = defaultdict(list), defaultdict(int), defaultdict(int)
    for unit, gram in pairs:
        members[gram].append(unit)
        total[unit] += 1
    out = []
    for gram in order:
        if any(has[u] < min(gamma, total[u]) for u in members[gram]):
            out.append(gram)
            for u in members[gram]:
                has[u] += 1
    return out
