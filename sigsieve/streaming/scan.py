"""The sieve on streams: matches, windowed rates, and signatures that span packets."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from sigsieve.operators import sieve as sv
from sigsieve.operators.index import CompiledIndex
from sigsieve.operators.verify import verify


def stream_matches(items: DataFrame, signatures: DataFrame, idx: CompiledIndex, engine: str = "rlike", id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """The same plan as in batch: a stateless filter and a join with static signatures (append mode)."""
    residual = list(idx.residual)
    own = signatures.where(~F.col("sig_id").isin(residual)) if residual else signatures
    out = verify(sv.sieve(items, idx, text_col), own, engine, id_col, text_col)
    if residual:
        out = out.unionByName(verify(items, signatures.where(F.col("sig_id").isin(residual)), engine, id_col, text_col))
    return out


def windowed_rate(flagged: DataFrame, length: str, slide: str | None = None, time_col: str = "ts", late: str | None = "2 hours") -> DataFrame:
    """(start, end, items, candidates, filter_rate) per window; on a stream, late rows beyond the
    watermark leave these statistics (never the matches)."""
    if late and flagged.isStreaming:
        flagged = flagged.withWatermark(time_col, late)
    w = F.window(time_col, length, slide) if slide else F.window(time_col, length)
    out = flagged.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("items"), F.count_if("is_candidate").alias("candidates"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items", "candidates", F.round(1 - F.col("candidates") / F.col("items"), 6).alias("filter_rate"))


def session_rate(flagged: DataFrame, key: str, gap: str = "30 minutes", time_col: str = "ts", late: str | None = "2 hours") -> DataFrame:
    """The same per key and session."""
    if late and flagged.isStreaming:
        flagged = flagged.withWatermark(time_col, late)
    out = flagged.groupBy(key, F.session_window(time_col, gap).alias("w")).agg(F.count(F.lit(1)).alias("items"), F.count_if("is_candidate").alias("candidates"))
    return out.select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items", "candidates")


def carry_over(packets: DataFrame, literals: list[tuple[int, str]], key: str = "user_id", order: str = "ts", text_col: str = "text", late: str = "2 hours", timeout_ms: int = 3_600_000) -> DataFrame:
    """(key, sig_id, at) for literal signatures within one key's bytes, across packet borders.

    State keeps the last ``longest - 1`` bytes of a key, so its size is bounded; a match is reported
    once, when its last byte arrives. Patterns of unbounded length can't be carried. Packets are
    taken in order within a batch; state idle for ``timeout_ms`` of event time is dropped.
    """
    needles = [(s, p.encode()) for s, p in literals]
    longest = max((len(p) for _, p in needles), default=1)

    def run(k, batches, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        tail, seen = (bytes(state.get[0]), state.get[1]) if state.exists else (b"", 0)
        rows = pd.concat(list(batches)).sort_values([order, text_col], kind="stable")
        out = []
        for text in rows[text_col]:
            data = (text or "").encode()
            own = tail + data
            for s, p in needles:
                at = own.find(p)
                while at >= 0:
                    if at + len(p) > len(tail):
                        out.append((k[0], s, seen - len(tail) + at))
                    at = own.find(p, at + 1)
            seen += len(data)
            tail = own[-(longest - 1) :] if longest > 1 else b""
        state.update((tail, seen))
        newest = max(int(rows[order].max().timestamp() * 1000), state.getCurrentWatermarkMs())
        state.setTimeoutTimestamp(newest + timeout_ms)
        yield pd.DataFrame(out, columns=[key, "sig_id", "at"])

    kind = packets.schema[key].dataType.simpleString()
    return packets.withWatermark(order, late).groupBy(key).applyInPandasWithState(run, f"{key} {kind}, sig_id long, at long", "tail binary, seen long", "append", GroupStateTimeout.EventTimeTimeout)


def drop_replays(packets: DataFrame, id_col: str = "item_id", time_col: str = "ts", within: str = "2 hours") -> DataFrame:
    """Packets once each: replays within the watermark are dropped, with state bounded by it."""
    if packets.isStreaming:
        return packets.withWatermark(time_col, within).dropDuplicatesWithinWatermark([id_col])
    return packets.dropDuplicates([id_col])


def enrich(matches: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Matches with a static table's columns (a stream-static join; unmatched keys stay)."""
    return matches.join(static, key, "left")
