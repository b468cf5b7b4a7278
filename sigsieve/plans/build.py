"""Index construction as a plan: signatures -> runs -> grams -> cover -> allocation -> compiled index.

All steps up to the cover are DataFrame plans over the signature side. The two order-dependent
steps (backward refinement, balanced allocation) run on the driver over the pairs within the
cover, which grow with the signatures and never with the data.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.operators import allocate, cover, grams
from sigsieve.operators.index import CompiledIndex, compile_index, map_symbols
from sigsieve.plans.params import SieveParams


@dataclass
class Construction:
    """Every intermediate of a construction, as plans or small driver values."""

    runs: DataFrame
    rs: DataFrame
    rank: DataFrame
    forward: DataFrame
    kept: list[int]
    n_forward: int
    allocation: list[tuple[int, int, int, bytes]]
    residual: list[int]
    params: SieveParams
    kept_plans: tuple[DataFrame, ...] = ()

    def compile(self, version: int = 1) -> CompiledIndex:
        return compile_entries(self.allocation, self.params, self.residual, version)

    def release(self) -> Construction:
        """Lets go of what is kept of the plans, once they aren't needed any more."""
        for df in self.kept_plans:
            df.unpersist()
        return self


def compile_entries(entries, params: SieveParams, residual=(), version: int = 1) -> CompiledIndex:
    """The compiled index, its grams and tails mapped to symbol classes where there are any."""
    if params.alphabet_map is not None:
        import numpy as np

        symbols, b = np.array(params.alphabet_map, np.uint8), params.b
        entries = [(s, a, int.from_bytes(map_symbols(g.to_bytes(max(b, 1), "big"), symbols)[-b:] if b else b"", "big"), map_symbols(t, symbols)) for s, a, g, t in entries]
    return compile_index(entries, params, residual, version)


def qgram_frequency(rs: DataFrame, items: DataFrame, raw_col: str, b: int) -> DataFrame:
    """(gram, tail, df): in how many sampled items each representative gram with its tail occurs.

    The signatures' own q-grams are the index, so the sample is scanned once by the kernel and
    only hits come out.
    """
    import numpy as np
    import pyarrow as pa

    from sigsieve.functions.arrow_bytes import column_bytes
    from sigsieve.functions.windows import Windows
    from sigsieve.operators.sieve import gram_counts

    own = rs.select("gram", "tail").distinct().toArrow().combine_chunks()
    spelt = [g.to_bytes(max(b, 1), "big")[-b:] + t if b else t for g, t in zip(own["gram"].to_pylist(), own["tail"].to_pylist(), strict=True)]
    data, at = column_bytes(pa.array(spelt, pa.large_binary()))
    stored = Windows(data, at[:-1], np.diff(at))
    counts = gram_counts(items, raw_col, stored, b)[stored.no] if len(spelt) else np.zeros(0, np.int64)
    return rs.sparkSession.createDataFrame(own.append_column("df", pa.array(counts)).select(["gram", "tail", "df"]), "gram long, tail binary, df long").where("df > 0")


def construct(signatures: DataFrame, params: SieveParams = SieveParams(), profile: DataFrame | None = None, sample: DataFrame | None = None, raw_col: str = "raw") -> Construction:
    """Builds everything for a signature set (sig_id, pattern, dialect, flags).

    ``profile`` (gram, tf) serves the order ``freq/tf``; ``sample`` items serve ``qgram_df`` and the
    rarest occurrence.
    """
    if params.order == "freq/tf" and profile is None or "qgram_df" in (params.order,) and sample is None:
        raise ValueError("this order needs a profile or a sample of the data")
    runs = grams.signature_runs(signatures, params).persist()
    rs = grams.representative_grams(runs, params).persist()
    held = [runs, rs]
    if params.order == "qgram_df" or params.occurrence == "rarest":
        df = qgram_frequency(rs, sample, raw_col, params.b)
        rs = rs.join(df, ["gram", "tail"], "left").withColumn("df", F.coalesce("df", F.lit(0))).persist()
        held.append(rs)
        if params.occurrence == "rarest":
            at = F.struct("df", "run_no", "off", "tail", "is_short")
            rs = rs.groupBy("sig_id", "alt_no", "gram").agg(F.min(at).alias("at")).select("sig_id", "alt_no", "gram", "at.*").persist()
            held.append(rs)
    freq = grams.gram_frequency(rs)
    if params.order == "qgram_df":
        cost = rs.groupBy("gram").agg(F.sum("df").alias("tf"))
        rank = grams.gram_rank(freq, cost)
    else:
        rank = grams.gram_rank(freq, profile if params.order == "freq/tf" else None)
    rank = rank.persist()
    forward = cover.cover_forward(rs, rank, params.gamma).persist()
    pairs = [((r.sig_id, r.alt_no), r.gram, r["rank"]) for r in cover.cover_pairs(rs, forward).collect()]
    order = [r.gram for r in forward.orderBy("rank").collect()]
    kept = cover.refine([(u, g) for u, g, _ in pairs], order, params.gamma) if params.refine else order
    inside = set(kept)
    pairs = [p for p in pairs if p[1] in inside]
    if params.policy == "balanced":
        chosen = allocate.balanced(pairs)
    else:
        frame = cover.cover_pairs(rs, forward).where(F.col("gram").isin(kept))
        got = allocate.random_allocation(frame, params.seed) if params.policy == "random" else allocate.first_allocation(frame)
        chosen = {(r.sig_id, r.alt_no): r.gram for r in got.collect()}
    tails = {(r.sig_id, r.alt_no, r.gram): (r.run_no, r.off, bytes(r.tail)) for r in rs.orderBy(F.desc("run_no"), F.desc("off")).select("sig_id", "alt_no", "gram", "run_no", "off", "tail").where(F.col("gram").isin(kept)).collect()}
    allocation = [(s, a, g, tails[s, a, g][2]) for (s, a), g in sorted(chosen.items())]
    residual = [r.sig_id for r in grams.pass_through(signatures, runs).select("sig_id").where("sig_id is not null").collect()]
    return Construction(runs, rs, rank, forward, kept, len(order), allocation, sorted(residual), params, (*held, rank, forward))


def build_counted(signatures: DataFrame, params: SieveParams = SieveParams(), version: int = 1, **data) -> tuple[CompiledIndex, int, int]:
    """The compiled index with the sizes of its forward and its refined cover: in arrays where the set
    allows it, else by plans that are released again."""
    from sigsieve.plans import arrays

    if params.order == "freq/tf" and data.get("profile") is None or arrays.counts_data(params) and data.get("sample") is None:
        raise ValueError("this order needs a profile or a sample of the data")
    if arrays.fits(signatures, params):
        entries, residual, n_forward, n_kept = arrays.allocate_arrays(signatures, params, **data)
        return compile_entries(entries, params, residual, version), n_forward, n_kept
    built = construct(signatures, params, **data)
    return built.release().compile(version), built.n_forward, len(built.kept)


def build_index(signatures: DataFrame, params: SieveParams = SieveParams(), version: int = 1, **data) -> CompiledIndex:
    """The compiled index alone."""
    return build_counted(signatures, params, version, **data)[0]
