"""The whole match: sieve, then verification of what it lets through."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.operators import sieve as sv
from sigsieve.operators.index import CompiledIndex
from sigsieve.operators.verify import ARROW_ENGINES, engine_function, verify
from sigsieve.plans.build import build_index
from sigsieve.plans.params import SieveParams


def match(items: DataFrame, signatures: DataFrame, params: SieveParams = SieveParams(), engine: str = "rlike", idx: CompiledIndex | None = None, use_sieve: bool = True, spread: int | None = None, leaf_hints: bool = False, id_col: str = "item_id", text_col: str = "text", raw_col: str | None = None, **data) -> DataFrame:
    """(id, sig_id): all matches; the same with and without the sieve.

    The sieve scans ``raw_col``, by default the text that is verified. Arrow engines run in one function
    with it. Candidates are few and uneven, so ``spread`` may deal them anew before verification. Signatures that no gram stands for are
    verified on every item in a second branch. With ``leaf_hints`` only what a hit may stand for is
    searched in an item instead of all signatures: the way to go with many signatures.
    """
    if not use_sieve:
        return verify(items, signatures, engine, id_col, text_col, raw_col)
    idx = idx or build_index(signatures, params, **data)
    residual = list(idx.residual)
    indexed = signatures.where(~F.col("sig_id").isin(residual)) if residual else signatures
    if leaf_hints:
        out = sv.hinted(items, indexed, idx, id_col, text_col, raw_col)
    elif engine in ARROW_ENGINES and not spread:
        out = sv.sieved(items, idx, engine_function(items, indexed, engine, raw_col), id_col, text_col, raw_col)
    else:
        candidates = sv.sieve(items, idx, raw_col or text_col)
        if spread:
            candidates = candidates.repartition(spread)
        out = verify(candidates, indexed, engine, id_col, text_col, raw_col)
    if residual:
        out = out.unionByName(verify(items, signatures.where(F.col("sig_id").isin(residual)), engine, id_col, text_col, raw_col))
    return out
