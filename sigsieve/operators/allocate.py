"""Allocation of signatures to leaves."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

UNIT = ("sig_id", "alt_no")


def balanced(pairs: list[tuple[object, int, int]]) -> dict[object, int]:
    """unit -> gram from (unit, gram, rank): fewest candidates first, then to the least loaded leaf.

    Ties: units by their order, leaves by rank. Each choice depends on the former, so it runs on
    the driver; its size is that of the signatures within the cover, whatever the data.
    """
    candidates = defaultdict(list)
    for unit, gram, rank in pairs:
        candidates[unit].append((rank, gram))
    load: dict[int, int] = defaultdict(int)
    out = {}
    for unit in sorted(candidates, key=lambda u: (len(candidates[u]), u)):
        _, _, gram = min((load[g], r, g) for r, g in candidates[unit])
        load[gram] += 1
        out[unit] = gram
    return out


def random_allocation(pairs: DataFrame, seed: int = 42) -> DataFrame:
    """A candidate leaf at random (by hash) for each alternative."""
    w = Window.partitionBy(*UNIT).orderBy(F.xxhash64(*UNIT, "gram", F.lit(seed)), "gram")
    return pairs.withColumn("rn", F.row_number().over(w)).where("rn = 1").select(*UNIT, "gram")


def first_allocation(pairs: DataFrame) -> DataFrame:
    """The best-ranked candidate leaf of each alternative."""
    return pairs.groupBy(*UNIT).agg(F.min_by("gram", "rank").alias("gram"))
