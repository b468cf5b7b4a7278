"""A sieve that keeps observing its data and swaps in a better index between micro-batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.measures.accuracy import scan_counters
from sigsieve.operators.grams import gram_profile
from sigsieve.operators.index import CompiledIndex
from sigsieve.plans.build import build_index
from sigsieve.plans.params import SieveParams
from sigsieve.streaming.scan import stream_matches


class AdaptiveSieve:
    """Decayed byte-pair counts drive the cover; answers don't depend on the version in use.

    ``process`` is a ``foreachBatch`` body. The profile has at most 256**b rows, held on the
    driver; a rebuild happens when the predicted share of positions that reach a leaf falls by
    more than ``gain``.
    """

    def __init__(self, signatures: DataFrame, params: SieveParams = SieveParams(), decay: float = 0.5, gain: float = 0.2, fraction: float = 1.0):
        self.signatures, self.params, self.decay, self.gain, self.fraction = signatures, params, decay, gain, fraction
        self.counts: dict[int, float] = {}
        self.index: CompiledIndex = build_index(signatures, params.but(order="freq"), version=1)
        self.history: list[dict[str, float]] = []

    def observe(self, items: DataFrame, raw_col: str = "text") -> None:
        """Adds a batch's (sampled) profile to the decayed counts."""
        part = items.where(F.pmod(F.xxhash64(raw_col), F.lit(1000)) < int(1000 * self.fraction)) if self.fraction < 1 else items
        new = {r.gram: r.tf for r in gram_profile(part, raw_col, self.params.b).collect()}
        self.counts = {g: self.decay * self.counts.get(g, 0.0) + new.get(g, 0) for g in self.counts.keys() | new.keys()}

    def reach(self, idx: CompiledIndex) -> float:
        """Predicted share of positions that reach a leaf: the costlier part of a scan."""
        total = sum(self.counts.values())
        return sum(self.counts.get(int(g), 0.0) for g in idx.grams) / total if total else 0.0

    def refresh(self) -> bool:
        """Rebuilds on the current profile and swaps if that is predicted to pay."""
        spark = self.signatures.sparkSession
        if not self.counts:
            return False
        profile = spark.createDataFrame([(int(g), int(n)) for g, n in self.counts.items()], "gram long, tf long")
        new = build_index(self.signatures, self.params.but(order="freq/tf"), version=self.index.version + 1, profile=profile)
        if self.reach(new) < (1 - self.gain) * self.reach(self.index):
            self.index = new
            return True
        return False

    def matches(self, items: DataFrame, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
        """All matches, whatever the version, signatures that no gram stands for included."""
        return stream_matches(items, self.signatures, self.index, "rlike", id_col, text_col)

    def process(self, sink, id_col: str = "item_id", text_col: str = "text"):
        """Body for ``foreachBatch``: match with the current version, hand on, observe, maybe swap.

        ``sink(matches, epoch, version)`` should be idempotent by epoch.
        """

        def body(batch: DataFrame, epoch: int) -> None:
            batch = batch.persist()
            sink(self.matches(batch, id_col, text_col), epoch, self.index.version)
            c = scan_counters(batch.withColumn("n_bytes", F.octet_length(text_col)), self.index, text_col)
            self.observe(batch, text_col)
            swapped = self.refresh()
            self.history.append({"epoch": float(epoch), "version": float(self.index.version), "swapped": float(swapped), "p_t": c["leaf_reaches"] / max(c["positions"], 1), "candidates": c["candidates"], "items": c["items"]})
            batch.unpersist()

        return body
