"""Representative grams of signatures as DataFrames."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sigsieve.plans.grammar import PatternError, rewrite_alike
from sigsieve.plans.params import SieveParams

PROFILE_BYTES = 1 << 20
RUNS = "sig_id long, alt_no int, run_no int, off int, bytes binary"


def signature_runs(signatures: DataFrame, params: SieveParams) -> DataFrame:
    """(sig_id, alt_no, run_no, off, bytes): the concrete runs of every alternative.

    ``off`` is the run's place among its alternative's run bytes. Signatures that can't be
    rewritten have no row (see :func:`pass_through`); null ids or patterns are passed over.
    """
    b, beta, cap = max(params.b, 1), params.beta, params.max_expansions

    def run(batches):
        known = {}
        for batch in batches:
            rows = []
            for sig, pattern, dialect, flags in zip(*(batch.column(c).to_pylist() for c in ("sig_id", "pattern", "dialect", "flags")), strict=True):
                try:
                    alternatives = rewrite_alike(known, pattern, dialect or "regex", flags or "", b, beta, cap, params.encoding)
                except PatternError:
                    alternatives = []
                for alt, runs in enumerate(alternatives):
                    at = 0
                    for no, text in enumerate(runs):
                        rows.append((sig, alt, no, at, text))
                        at += len(text)
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["sig_id", "alt_no", "run_no", "off", "bytes"])

    return signatures.where("sig_id is not null and pattern is not null").select("sig_id", "pattern", "dialect", "flags").mapInArrow(run, RUNS)


def unit_runs(runs: pa.Table):
    """(sig_id, alt_no -> runs) of collected runs in order of signature, alternative and run."""
    last, own = None, {}
    for batch in runs.to_batches(max_chunksize=65_536):
        for sig, alt, text in zip(batch["sig_id"].to_pylist(), batch["alt_no"].to_pylist(), batch["bytes"].to_pylist(), strict=True):
            if sig != last:
                if own:
                    yield last, own
                last, own = sig, {}
            own.setdefault(alt, []).append(text)
    if own:
        yield last, own


def other_run(runs: list[bytes], chosen: bytes) -> bytes:
    """The longest run that isn't part of the chosen one; empty if there is none."""
    return max((x for x in runs if x not in chosen), key=len, default=b"")


def pass_through(signatures: DataFrame, runs: DataFrame) -> DataFrame:
    """Signatures that no gram can stand for: verified on every item."""
    return signatures.join(runs.select("sig_id").distinct(), "sig_id", "left_anti")


def gram_number(column) -> F.Column:
    """Bytes (at most seven) as a number; the empty gram is 0."""
    return F.coalesce(F.conv(F.hex(column), 16, 10).cast("long"), F.lit(0).cast("long"))


def representative_grams(runs: DataFrame, params: SieveParams) -> DataFrame:
    """(sig_id, alt_no, gram, run_no, off, tail, is_short): each gram that may stand for an alternative.

    A gram qualifies where ``beta`` concrete bytes follow its ``b``; of several places the
    leftmost. An alternative without any is short: the head of its longest run stands for it,
    with what follows as a shorter tail.
    """
    b, beta = params.b, params.beta
    place = f"transform(sequence(1, greatest(length(bytes) - {b + beta - 1}, 1)), i -> struct(i, substring(bytes, i, {b}) as gram, substring(bytes, i + {b}, {beta}) as tail))"
    full = runs.where(F.length("bytes") >= b + beta).select("sig_id", "alt_no", "run_no", "off", F.explode(F.expr(place)).alias("p"))
    full = full.select("sig_id", "alt_no", gram_number("p.gram").alias("gram"), "run_no", (F.col("off") + F.col("p.i") - 1).alias("off"), F.col("p.tail").alias("tail"))
    if params.occurrence == "leftmost":
        at = F.struct("run_no", "off", "tail")
        full = full.groupBy("sig_id", "alt_no", "gram").agg(F.min(at).alias("at")).select("sig_id", "alt_no", "gram", "at.*")
    units = full.select("sig_id", "alt_no").distinct()
    longest = Window.partitionBy("sig_id", "alt_no").orderBy(F.desc(F.length("bytes")), "run_no")
    short = runs.join(units, ["sig_id", "alt_no"], "left_anti").withColumn("rn", F.row_number().over(longest)).where("rn = 1")
    short = short.select("sig_id", "alt_no", gram_number(F.expr(f"substring(bytes, 1, {b})")).alias("gram"), "run_no", "off", F.expr(f"substring(bytes, {b + 1}, {beta})").alias("tail"))
    return full.withColumn("is_short", F.lit(False)).unionByName(short.withColumn("is_short", F.lit(True)))


def gram_frequency(rs: DataFrame) -> DataFrame:
    """(gram, freq): alternatives for which the gram is representative."""
    return rs.select("sig_id", "alt_no", "gram").distinct().groupBy("gram").agg(F.count(F.lit(1)).alias("freq"))


def gram_rank(freq: DataFrame, profile: DataFrame | None = None, eps: float = 1.0) -> DataFrame:
    """(gram, freq, tf, rank): by frequency, or by frequency over the data's term frequency.

    At most 256**b rows exist, so the total order is over a bounded table. Ties go to the
    smaller gram.
    """
    if profile is None:
        ranked = freq.withColumn("tf", F.lit(0).cast("long"))
        weight = F.col("freq").cast("double")
    else:
        ranked = freq.join(profile.select("gram", "tf"), "gram", "left").withColumn("tf", F.coalesce("tf", F.lit(0)).cast("long"))
        weight = F.col("freq") / (F.lit(eps) + F.col("tf"))
    return ranked.withColumn("rank", F.row_number().over(Window.orderBy(weight.desc(), "gram"))).select("gram", "freq", "tf", "rank")


def gram_profile(items: DataFrame, raw_col: str = "raw", b: int = 2) -> DataFrame:
    """(gram, tf, df) over all byte positions of all items, counted by a vectorised kernel.

    Each task adds up one row per gram it meets, so what is shuffled is bounded by 256**b
    rows a task.
    """
    import numpy as np

    from sigsieve.functions.arrow_bytes import column_bytes

    if not 1 <= b <= 3:
        raise ValueError("profiles are for b of 1 to 3; order by qgram_df for longer grams")

    def run(batches):
        tf, df = np.zeros(256**b, np.int64), np.zeros(256**b, np.int64)
        for batch in batches:
            raw, offsets = column_bytes(batch.column(0))
            s = 0
            while s < len(offsets) - 1:  # runs of about a megabyte of items, a larger item by itself
                e = min(max(int(np.searchsorted(offsets, offsets[s] + PROFILE_BYTES, "right")) - 1, s + 1), len(offsets) - 1)
                ends, own, seen = offsets[s : e + 1] - offsets[s], raw[offsets[s] : offsets[e]], np.zeros(0, np.int64)
                s = e
                for at in range(0, max(len(own) - b + 1, 0), PROFILE_BYTES):
                    m = min(PROFILE_BYTES, len(own) - b + 1 - at)
                    key = np.zeros(m, np.int64)
                    for k in range(b):
                        key = (key << 8) | own[at + k : at + k + m]
                    item = np.searchsorted(ends, np.arange(at, at + m), "right") - 1
                    ok = np.arange(at, at + m) + b <= ends[item + 1]
                    key, item = key[ok], item[ok]
                    tf += np.bincount(key, minlength=len(tf))
                    seen = np.union1d(seen, item * 256**b + key)
                df += np.bincount(seen % 256**b, minlength=len(df))
        some = np.flatnonzero(tf)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(tf[some]), pa.array(df[some])], ["gram", "tf", "df"])

    part = items.select(raw_col).mapInArrow(run, "gram long, tf long, df long")
    return part.groupBy("gram").agg(F.sum("tf").alias("tf"), F.sum("df").alias("df"))


def gram_profile_sql(items: DataFrame, text_col: str) -> DataFrame:
    """The same for b = 2 in built-in functions: the plan that SQL engines share. For small data."""
    raw = F.encode(F.col(text_col), "UTF-8")
    pos = items.select(F.monotonically_increasing_id().alias("item"), raw.alias("raw")).where(F.length("raw") >= 2)
    grams = pos.select("item", F.explode(F.expr("transform(sequence(1, length(raw) - 1), i -> substring(raw, i, 2))")).alias("g"))
    per_item = grams.groupBy("item", "g").agg(F.count(F.lit(1)).alias("n"))
    return per_item.groupBy("g").agg(F.sum("n").alias("tf"), F.count(F.lit(1)).alias("df")).select(gram_number("g").alias("gram"), "tf", "df")
