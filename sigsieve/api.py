"""SQL surface: functions and views for ``spark.sql``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from sigsieve.operators.index import CompiledIndex
from sigsieve.operators.sieve import sieve, sieve_function
from sigsieve.plans.build import build_index
from sigsieve.plans.grammar import rewrite
from sigsieve.plans.match import match
from sigsieve.plans.params import SieveParams

__all__ = ["SieveParams", "build_index", "match", "register"]


def register(spark: SparkSession, signatures: DataFrame, params: SieveParams = SieveParams(), idx: CompiledIndex | None = None, items: DataFrame | None = None) -> CompiledIndex:
    """Registers ``sieve_hit(raw)``, ``match_positions(text, pattern)``, ``rewrite_signature(pattern,
    dialect)`` and the view ``signatures``; with items also ``items``, ``candidates`` and ``matches``.
    Gives the index in use."""
    idx = idx or build_index(signatures, params)
    spark.udf.register("sieve_hit", sieve_function(spark, idx))
    signatures.createOrReplaceTempView("signatures")
    if items is not None:
        items.createOrReplaceTempView("items")
        sieve(items, idx, "text").createOrReplaceTempView("candidates")
        match(items, signatures, idx=idx).createOrReplaceTempView("matches")

    @udtf(returnType="start int, end int")
    class MatchPositions:
        def eval(self, text: str, pattern: str):
            import re

            for m in re.finditer(pattern, text or ""):
                yield m.start(), m.end()

    @udtf(returnType="alt_no int, run_no int, bytes binary")
    class RewriteSignature:
        def eval(self, pattern: str, dialect: str):
            for alt, runs in enumerate(rewrite(pattern, dialect)):
                for no, text in enumerate(runs):
                    yield alt, no, text

    spark.udtf.register("match_positions", MatchPositions)
    spark.udtf.register("rewrite_signature", RewriteSignature)
    return idx
