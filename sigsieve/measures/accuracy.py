"""Filter rates, error classes, leaf balance and memory."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from sigsieve.functions.bloom import false_positive
from sigsieve.operators.index import CompiledIndex
from sigsieve.operators.kernel import Counters
from sigsieve.operators.sieve import measured, probe, sieve


def filter_rate(flagged: DataFrame, *by: str) -> DataFrame:
    """Share of items, and of bytes, that are discarded; with counts of what goes to verification."""
    kept = F.when(F.col("is_candidate"), F.col("n_bytes")).otherwise(0)
    total = F.sum("n_bytes")
    return flagged.groupBy(*by).agg(
        F.count(F.lit(1)).alias("items"), F.count_if(F.col("is_candidate")).alias("candidates"), F.sum(kept).alias("candidate_bytes"),
        F.round(1 - F.count_if(F.col("is_candidate")) / F.count(F.lit(1)), 6).alias("filter_rate"), F.round(1 - F.sum(kept) / F.when(total > 0, total), 6).alias("byte_filter_rate"),
    )


def false_negatives(items: DataFrame, matches: DataFrame, idx: CompiledIndex, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """Items that match an indexed signature but aren't candidates: always empty."""
    real = matches.where(~F.col("sig_id").isin(list(idx.residual))) if idx.residual else matches
    return real.select(id_col).distinct().join(sieve(items, idx, text_col).select(id_col), id_col, "left_anti")


def error_classes(items: DataFrame, matches: DataFrame, idx: CompiledIndex, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(id, class) of candidates: true positive, type A (an indexed substring occurs, no signature
    does) or type B (only collisions)."""
    hits = probe(items, idx, id_col, text_col).groupBy(id_col).agg(F.bool_or("is_indexed").alias("real"))
    found = matches.select(F.col(id_col).alias("__m")).distinct()
    both = hits.join(found, F.col(id_col) == F.col("__m"), "left")
    return both.select(id_col, F.when(F.col("__m").isNotNull(), "true_positive").when(F.col("real"), "type_a").otherwise("type_b").alias("class"))


def scan_counters(items: DataFrame, idx: CompiledIndex, text_col: str = "text") -> dict[str, float]:
    """Totals of a scan's counters with items, bytes and candidates, in one pass."""
    m = measured(items, idx, text_col)
    row = m.agg(F.count(F.lit(1)).alias("items"), F.sum("n_bytes").alias("bytes"), F.count_if(F.col("scan.candidate")).alias("candidates"), F.sum(F.when(F.col("scan.candidate"), F.col("n_bytes")).otherwise(0)).alias("candidate_bytes"), *[F.sum(f"scan.{c}").alias(c) for c in Counters.__dataclass_fields__]).first()
    return {k: float(v or 0) for k, v in row.asDict().items()}


def index_stats(idx: CompiledIndex) -> dict[str, float]:
    """Static shares of non-empty leaves, load spread, splits, theory of collisions and memory."""
    load = idx.load[idx.filter_of >= 0] if len(idx.load) else idx.load
    loads = np.array([n for n in idx.load[: len(idx.load)]], float)
    p = idx.params
    own = {"leaves": float(len(idx.grams)), "p_t_static": len(idx.grams) / 256**p.b, "load_max": float(loads.max(initial=0)), "load_mean": float(loads.mean()) if len(loads) else 0.0, "load_std": float(loads.std()) if len(loads) else 0.0}
    own |= {"load_p99": float(np.percentile(loads, 99)) if len(loads) else 0.0, "split_leaves": float(len(idx.child_of)), "residual": float(len(idx.residual))}
    own["p_h_theory"] = float(np.mean([false_positive(p.bloom_bits, int(n), len(p.hashes)) for n in load])) if len(load) else 0.0
    return own | {f"bytes_{k}": float(v) for k, v in idx.memory().items()}


def observed(flagged: DataFrame, name: str = "sieve") -> tuple[DataFrame, Observation]:
    """The same rows with counts gathered on the way to any action: items, bytes, candidates."""
    o = Observation(name)
    return flagged.observe(o, F.count(F.lit(1)).alias("items"), F.sum("n_bytes").alias("bytes"), F.count_if("is_candidate").alias("candidates")), o
