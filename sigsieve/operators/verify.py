"""Verification: the definitive check of candidates, by interchangeable engines."""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.functions.worker_cache import SignatureRows, Tests, kept
from sigsieve.plans.grammar import to_regex

ARROW_ENGINES = ("python", "alternation", "automaton", "skip")
MAX_BROADCAST_BYTES, MAX_TEST_BYTES = 64 << 20, 1 << 29


def with_regex(signatures: DataFrame) -> DataFrame:
    """Adds ``regex``: each signature in the dialect that all engines share."""

    @F.arrow_udf(T.StringType())
    def run(pattern: pa.Array, dialect: pa.Array, flags: pa.Array) -> pa.Array:
        rows = zip(pattern.to_pylist(), dialect.to_pylist(), flags.to_pylist(), strict=True)
        return pa.array([None if p is None else to_regex(p, d or "regex", f or "") for p, d, f in rows], pa.string())

    return signatures.withColumn("regex", run("pattern", "dialect", "flags"))


def _small(df: DataFrame, most: int = MAX_BROADCAST_BYTES) -> bool:
    size = df.agg(F.sum(F.length("pattern") + 16)).first()[0] or 0
    return size <= most


def verify(items: DataFrame, signatures: DataFrame, engine: str = "rlike", id_col: str = "item_id", text_col: str = "text", raw_col: str | None = None) -> DataFrame:
    """(id, sig_id): every item and signature that match.

    ``rlike``: a nested-loop join, signatures broadcast where their checked size allows, else left
    to the planner. ``literal``: the same with ``contains`` for literal signatures. ``python``: compiled
    regexes in an Arrow function, one by one. ``alternation``: the same behind one combined test.
    ``automaton``, ``skip``: string search for a run of each signature, then the regexes of what is found
    (it may go over ``raw_col``, if binary as a character a byte).
    """
    if engine in ("rlike", "literal"):
        s = signatures.select("sig_id", "pattern") if engine == "literal" else with_regex(signatures).select("sig_id", "pattern", F.col("regex").alias("__re"))
        on = F.expr(f"contains({text_col}, pattern)") if engine == "literal" else F.expr(f"{text_col} RLIKE __re")
        return items.select(id_col, text_col).join(F.broadcast(s) if _small(signatures) else s, on).select(id_col, "sig_id")
    run = F.arrow_udf(engine_function(items, signatures, engine, raw_col), T.ArrayType(T.LongType()))
    return items.select(id_col, F.explode(run(F.col(raw_col or text_col), F.col(text_col))).alias("sig_id"))


def engine_function(items: DataFrame, signatures: DataFrame, engine: str, raw_col: str | None = None) -> Callable[[pa.Array, pa.Array], pa.Array]:
    """What an Arrow engine does with a scanned column and the texts: a list of sig_id for each."""
    if engine in ("automaton", "skip"):
        from sigsieve.operators.baselines import string_engine

        return string_engine(items, signatures, engine, raw_col=raw_col)
    if engine not in ("python", "alternation"):
        raise ValueError(f"no such engine: {engine}")
    rows = signature_tests(signatures)
    shared = items.sparkSession.sparkContext.broadcast(rows)
    combined, token = engine == "alternation", uuid.uuid4().hex

    def machine():
        ids = sorted(shared.value)
        groups = [ids[k : k + 64] for k in range(0, len(ids), 64)]
        pattern = lambda s: re.escape(shared.value[s][1]) if shared.value[s][0] else shared.value[s][1]
        return Tests(shared.value), [(g, re.compile("|".join(f"(?:{pattern(s)})" for s in g), re.ASCII) if combined else None) for g in groups]

    def run(scanned: pa.Array, text: pa.Array) -> pa.Array:
        test, groups = kept(token, machine)
        out = []
        for t in text.to_pylist():
            found = []
            for g, one in groups if t is not None else ():
                if one is None or one.search(t):
                    found += [s for s in g if test(s, t)]
            out.append(found)
        return pa.array(out, pa.list_(pa.int64()))

    return run


def signature_tests(signatures: DataFrame, also: dict[int, bytes] | None = None) -> SignatureRows:
    """sig_id -> (literal, text or regex) on the driver, of checked size. ``also``: bytes that an item must hold besides."""
    if not _small(signatures, MAX_TEST_BYTES):
        raise ValueError("partition the signatures by family and match once for each")
    plain = F.expr("dialect = 'literal' and coalesce(flags, '') = ''")
    rows = with_regex(signatures.where("sig_id is not null and pattern is not null")).select("sig_id", F.coalesce(plain, F.lit(False)).alias("plain"), F.when(plain, F.col("pattern")).otherwise(F.col("regex")).alias("p")).toArrow()
    return SignatureRows(rows["sig_id"].to_numpy(), rows["plain"].to_numpy(), rows["p"].cast(pa.large_string()).combine_chunks(), also or {})


def occurrences(items: DataFrame, signatures: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(id, sig_id, start, end): all non-overlapping occurrences, in characters, end exclusive."""
    s = with_regex(signatures).select("sig_id", "pattern", F.col("regex").alias("__re"))
    both = items.select(id_col, text_col).join(F.broadcast(s) if _small(signatures) else s, F.expr(f"{text_col} RLIKE __re"))

    @F.arrow_udf(T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())])))
    def spans(text: pa.Array, regex: pa.Array) -> pa.Array:
        kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
        return pa.array([[{"start": m.start(), "end": m.end()} for m in re.finditer(r, t, re.ASCII)] for t, r in zip(text.to_pylist(), regex.to_pylist(), strict=True)], kind)

    return both.select(id_col, "sig_id", F.explode(spans(text_col, "__re")).alias("m")).select(id_col, "sig_id", F.col("m.start").alias("start"), F.col("m.end").alias("end"))
