"""Connected components by alternating star contractions, wholly distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.llm.common import cut


#: Edges a task handles; a small edge list doesn't spread over all shuffle partitions.
TASK_EDGES = 50_000


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())


def connected_components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component) for every node of ``edges``: component is the smallest node reachable.

    Every round hooks the larger neighbours of a node on its smallest one, then the
    smaller ones; depth falls geometrically. Minima are combined before shuffling and
    a hub's edges meet its minimum in a join that adaptive execution may split, so no
    task has to hold a hub. The edge list is checkpointed each round; only a count and
    a checksum come to the driver. Empty input gives an empty result; null ends are dropped.
    """
    e = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u is not null and v is not null and u <> v").distinct()
    e = cut(e)
    mark = _mark(e)
    while mark[0]:
        few = max(8, mark[0] // TASK_EDGES)
        e = e.coalesce(few)
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least("u", F.min("v")).alias("m")).coalesce(few)
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).coalesce(few).distinct().coalesce(few)
        least = large.groupBy("u").agg(F.min("v").alias("m")).coalesce(few)
        hooked = large.join(least, "u")
        small = hooked.select("u", F.col("m").alias("v")).union(hooked.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")))
        e = cut(small.coalesce(few).distinct().coalesce(few))
        if (now := _mark(e)) == mark:
            break
        mark = now
    roots = e.select(F.col("v").alias("node")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots.select("node", F.col("node").alias("component")))
