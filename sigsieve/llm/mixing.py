"""Mixing of sources to target weights by systematic sampling, in DataFrame operations only.

Targets: a source's weight buys a share of the mix until its cap (a multiple of its size);
the excess is shared again by weight. That fixed point is a water level, found by a running
sum over the sources ordered by cap per weight.

Sampling: each document of a source expects target/size copies. Prefix sums of these run
over documents in order of size, a random offset is added once per source and a document is
emitted once for each integer boundary its interval crosses. Since documents of alike size are
neighbours, the words taken come near the target. The running rank is two-level (counts of
cells of size class and salt, then rank within a cell), so a source with a third of all rows,
or one size that they share, is never in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sigsieve.llm.common import WORD_PATTERN, cut, fresh


def word_count(column) -> F.Column:
    return F.coalesce(F.regexp_count(column, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def _fraction(text: F.Column, digits: int = 8) -> F.Column:
    """A number in [0, 1) from a text's MD5, the same in any engine."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long") / F.lit(float(16**digits))


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size, target) from (source, source_size): one row per source.

    Sources by code point, null last, take the weights in turn. Single-partition windows
    here see one row per source.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    every = Window.partitionBy()
    turn = (F.row_number().over(order) - 1) % len(weights)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int"))
    s = sizes.withColumn("weight", weight).withColumn("limit", F.col("source_size") * F.lit(float(cap)))
    s = s.withColumn("budget", F.sum("source_size").over(every) * F.lit(float(share)))
    before = Window.orderBy(F.col("limit") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    left = F.col("budget") - F.coalesce(F.sum("limit").over(before), F.lit(0.0))
    rest = F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    s = s.withColumn("full", left / rest >= F.col("limit") / F.col("weight"))
    spent = F.sum(F.when(F.col("full"), F.col("limit")).otherwise(0.0)).over(every)
    heavy = F.sum(F.when(F.col("full"), 0.0).otherwise(F.col("weight"))).over(every)
    level = (F.col("budget") - spent) / F.when(heavy > 0, heavy)
    return s.withColumn("target", F.when(F.col("full"), F.col("limit")).otherwise(level * F.col("weight"))).select("source", "source_size", "target")


def plan_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix", splits: int = 256, **targets) -> DataFrame:
    """(id, source, size, rows, source_size, target, copies) for each distinct (id, source, size).

    ``rows`` is how many input rows share these values; each of them is emitted ``copies``
    times. Null or wordless texts have size 0; a source without words has target 0. Null
    sources are one source, null ids one document. Reruns give the same copies.
    """
    cap = targets.get("cap", 2.0)
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.col(source_col).cast("string").alias("source"), word_count(text_col).alias("size"))
    units = narrow.groupBy("id", "source", "size").agg(F.count(F.lit(1)).alias("rows"))
    bits = F.length(F.bin("size"))
    shifted = F.floor(F.col("size") / F.pow(F.lit(2.0), F.greatest(bits - 4, F.lit(0)).cast("double"))).cast("long")
    key = F.coalesce(F.col("id").cast("string"), F.lit(""))
    salt = (F.conv(F.substring(F.md5(key), 1, 4), 16, 10).cast("int") % splits).cast("int")
    units = cut(units.withColumns({"cls": (bits * 8 + shifted % 8).cast("int"), "salt": salt}))
    # per cell first: whatever share of rows a source has, a cell is small
    cells = cut(units.groupBy("source", "cls", "salt").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("size") * F.col("rows")).alias("words")))
    goal = source_targets(cells.groupBy("source").agg(F.sum("words").alias("source_size")), **targets)
    ahead = Window.partitionBy("source").orderBy("cls", "salt").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.withColumn("ahead", F.coalesce(F.sum("n").over(ahead), F.lit(0))).select(F.col("source").alias("s"), F.col("cls").alias("c"), F.col("salt").alias("h"), "ahead")
    goal = goal.select(F.col("source").alias("g"), "source_size", "target")
    cells = cells.join(goal, F.col("s").eqNullSafe(F.col("g")))
    cell = Window.partitionBy("source", "cls", "salt").orderBy("size", F.col("id").asc_nulls_first())
    ranked = units.withColumn("own", F.row_number().over(cell))
    ranked = ranked.join(cells, ranked.source.eqNullSafe(F.col("s")) & (F.col("cls") == F.col("c")) & (F.col("salt") == F.col("h")))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    offset = _fraction(F.concat(F.lit(seed + ":"), F.coalesce("source", F.lit(""))))
    rank = F.col("ahead") + F.col("own")
    copies = F.floor(rate * rank + offset) - F.floor(rate * (rank - 1) + offset)
    return ranked.select("id", "source", "size", "rows", "source_size", "target", F.least(copies, F.lit(int(cap))).cast("long").alias("copies"))


def mix_report(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """One row per document row: (id, size, source_size, target, taken, copies)."""
    p = plan_mix(docs, id_col, **options)
    p = p.withColumn("__r", F.explode(F.sequence(F.lit(1).cast("long"), "rows")))
    return p.select(F.col("id").alias(id_col), "size", F.col("source_size").cast("long").alias("source_size"), "target", (F.col("size") * F.col("copies")).alias("taken"), "copies")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The mix itself: each document row as often as it is taken; all columns stay.

    Documents without words expect as many copies as the others of their source.
    """
    n, copy, *mine = fresh(docs, "n", "copy", "id", "source", "size", "copies")
    p = plan_mix(docs, id_col, text_col, source_col, **options).where("copies > 0").select(*[F.col(c).alias(m) for c, m in zip(("id", "source", "size", "copies"), mine, strict=True)])
    sized = docs.withColumn(n, word_count(text_col))
    on = sized[id_col].cast("long").eqNullSafe(p[mine[0]]) & sized[source_col].cast("string").eqNullSafe(p[mine[1]]) & (F.col(n) == F.col(mine[2]))
    return sized.join(p, on).withColumn(copy, F.explode(F.sequence(F.lit(1).cast("long"), mine[3]))).select(*docs.columns)
