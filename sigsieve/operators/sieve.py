"""The sieve as a filter of a DataFrame, and its relatives.

The scan is a scalar Arrow function inside ``filter``: Catalyst still pushes native predicates and
column pruning below it, and no shuffle happens before verification. The index is broadcast; it
grows with the signatures only, and its size is checked.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.functions.arrow_bytes import column_bytes
from sigsieve.functions.windows import Windows, distinct, slices, spread
from sigsieve.functions.worker_cache import Tests, kept
from sigsieve.operators.grams import other_run, signature_runs, unit_runs
from sigsieve.operators.index import CompiledIndex, Entries, map_symbols
from sigsieve.operators.kernel import Counters, Hits, scan

MAX_INDEX_BYTES = 1 << 30
#: Items whose hits are held at once.
GROUP_BYTES = 1 << 20

COUNTERS = T.StructType([T.StructField("candidate", T.BooleanType()), *[T.StructField(c, T.LongType()) for c in Counters.__dataclass_fields__]])


def broadcast_index(spark: SparkSession, idx: CompiledIndex):
    """The index without its construction entries, for executors."""
    size = sum(idx.memory().values())
    if size > MAX_INDEX_BYTES:
        raise ValueError(f"index of {size} bytes: partition the signatures by family and scan once for each")
    from dataclasses import replace

    return spark.sparkContext.broadcast(replace(idx, entries=[]))


def sieve_function(spark: SparkSession, idx: CompiledIndex):
    """Boolean column function of a string or binary column: may the item match?"""
    shared = broadcast_index(spark, idx)

    @F.arrow_udf(T.BooleanType())
    def sieve_hit(raw: pa.Array) -> pa.Array:
        data, offsets = column_bytes(raw)
        return pa.array(scan(shared.value, data, offsets))

    return sieve_hit


def sieve(items: DataFrame, idx: CompiledIndex, raw_col: str = "raw") -> DataFrame:
    """Items that may hold a match (null items hold none). Never loses one."""
    return items.where(sieve_function(items.sparkSession, idx)(F.col(raw_col)))


def flag(items: DataFrame, idx: CompiledIndex, raw_col: str = "raw") -> DataFrame:
    """Adds ``is_candidate``."""
    return items.withColumn("is_candidate", sieve_function(items.sparkSession, idx)(F.col(raw_col)))


def measured(items: DataFrame, idx: CompiledIndex, raw_col: str = "raw") -> DataFrame:
    """Adds a struct ``scan`` with the verdict and, on one row of each batch, the batch's counters.

    Summing a counter over all rows gives the scan's total.
    """
    shared, known = broadcast_index(items.sparkSession, idx), items.sparkSession.sparkContext.broadcast(idx.stored())

    @F.arrow_udf(COUNTERS)
    def run(raw: pa.Array) -> pa.Array:
        data, offsets = column_bytes(raw)
        count = Counters()
        hit = scan(shared.value, data, offsets, count, stored=known.value)
        cols = [pa.array(hit)]
        for name in Counters.__dataclass_fields__:
            own = np.zeros(len(hit), np.int64)
            if len(own):
                own[0] = getattr(count, name)
            cols.append(pa.array(own))
        return pa.StructArray.from_arrays(cols, ["candidate", *Counters.__dataclass_fields__])

    return items.withColumn("scan", run(F.col(raw_col)))


def probe(items: DataFrame, idx: CompiledIndex, id_col: str = "item_id", raw_col: str = "raw") -> DataFrame:
    """(id, pos, gram, tail, stage, is_indexed): every hit with the bytes that made it.

    A hit in a list of short tails has a row for each stored tail that the bytes there start with.
    ``is_indexed`` tells whether gram and tail are stored exactly; else a filter collided.
    For diagnosis and leaf hints; the plain sieve passes nothing on.
    """
    spark, kind = items.sparkSession, items.schema[id_col].dataType
    shared = broadcast_index(spark, idx)
    known = spark.sparkContext.broadcast({(g, t) for _, _, g, t in idx.entries})
    b, beta = idx.params.b, idx.params.beta

    def run(batches):
        for batch in batches:
            raw, offsets = column_bytes(batch.column("raw"))
            h = Hits()
            scan(shared.value, raw, offsets, hits=h)
            if not h.position:
                continue
            pos, item, lists = (np.concatenate(x) for x in (h.position, h.item, h.in_list))
            symbols = shared.value.symbols
            grams, tails, exact, place, owner, stage = [], [], [], [], [], []
            for p, i, short in zip(pos, item, lists, strict=True):
                own = raw[p : min(p + b + beta, offsets[i + 1])].tobytes()
                if symbols is not None:
                    own = bytes(symbols[c] for c in own)
                g, t = int.from_bytes(own[:b], "big"), own[b:]
                every = [t[:k] for k in range(len(t) + 1) if (g, t[:k]) in known.value] if short else []
                for t in every or [t]:
                    grams.append(g)
                    tails.append(t)
                    exact.append((g, t) in known.value)
                    place.append(int(p - offsets[i]))
                    owner.append(i)
                    stage.append("list" if short else "filter")
            yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(owner, pa.int64())), pa.array(place, pa.int64()), pa.array(grams, pa.int64()), pa.array(tails, pa.binary()), pa.array(stage, pa.string()), pa.array(exact, pa.bool_())], ["id", "pos", "gram", "tail", "stage", "is_indexed"])

    schema = T.StructType([T.StructField("id", kind), T.StructField("pos", T.LongType()), T.StructField("gram", T.LongType()), T.StructField("tail", T.BinaryType()), T.StructField("stage", T.StringType()), T.StructField("is_indexed", T.BooleanType())])
    return items.select(F.col(id_col).alias("id"), F.col(raw_col).alias("raw")).mapInArrow(run, schema).withColumnRenamed("id", id_col)


def distinct_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    first = np.ones(len(a), bool)
    first[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return a[first], b[first]


class Hints:
    """What a hit may stand for: from its gram and tail to the runs that hold them, and to whose they are.

    A run is known by its bytes and by the gram's place in it, so signatures that share gram and tail
    are told apart by one look-up for each length and place, however many share them.
    """

    def __init__(self, idx: CompiledIndex, runs: pa.Table):
        b = idx.params.b
        spelt, chosen, off, sigs, also = [], [], [], [], {}
        mapped = (lambda x: map_symbols(x, idx.symbols)) if idx.symbols is not None else (lambda x: x)
        units, (sig, own) = unit_runs(runs), (None, {})
        for s, a, g, t in idx.entries if isinstance(idx.entries, Entries) else sorted(idx.entries):
            while units is not None and (sig is None or sig < s):
                sig, own = next(units, (s, {}))
                units = units if own else None
            key, alternative = g.to_bytes(max(b, 1), "big")[-b:] + t if b else t, own.get(a, ()) if sig == s else ()
            run = max((x for x in alternative if key in mapped(x)), key=len, default=None)
            if run is not None and len(own) == 1 and (more := other_run(alternative, run)):
                also[s] = more
            run = key if run is None else mapped(run)
            spelt.append(key)
            chosen.append(run)
            off.append(run.find(key))
            sigs.append(s)
        self.also = also
        data, at = column_bytes(pa.array(spelt, pa.large_binary()))
        self.keys = Windows(data, at[:-1], np.diff(at))
        data, at = column_bytes(pa.array(chosen, pa.large_binary()))
        self.runs = Windows(data, at[:-1], np.diff(at))
        del spelt, chosen
        off = np.array(off, np.int64)
        shapes = np.unique(np.stack([self.keys.no, off, np.diff(at)], axis=1), axis=0)  # by key: a run's place of the key, and its length
        self.shape_at = np.searchsorted(shapes[:, 0], np.arange(len(self.keys) + 1))
        self.shapes = shapes[:, 1:].astype(np.int32)
        order = np.lexsort((off, self.runs.no))
        self.owner_run, self.owner_off, self.owner_sig = self.runs.no[order], off[order], np.array(sigs, np.int64)[order]
        self.owner_code = self.owner_run << 32 | self.owner_off
        del self.keys.no, self.runs.no, self.owner_run, self.owner_off
        self.lengths, self.full = np.unique(self.keys.size).tolist(), b + idx.params.beta

    def pairs(self, raw: np.ndarray, ends: np.ndarray, pos: np.ndarray, item: np.ndarray, short: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(item, sig_id), each once, of all runs around hits."""
        found = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        for n in self.lengths:
            at = np.flatnonzero((short | (n == self.full)) & (pos + n <= ends[item + 1]))
            key = self.keys.find(raw, pos[at], np.full(len(at), n))
            at, key = at[key >= 0], key[key >= 0]
            many = self.shape_at[key + 1] - self.shape_at[key]
            for a, z in slices(many, 262_144):
                row, nth = spread(many[a:z])
                off, size = self.shapes[self.shape_at[key[a:z][row]] + nth].T.astype(np.int64)
                i, begin = item[at[a:z][row]], pos[at[a:z][row]] - off
                inside = (begin >= ends[i]) & (begin + size <= ends[i + 1])
                i, begin, size, off = i[inside], begin[inside], size[inside], off[inside]
                run = self.runs.find(raw, begin, size)
                code, i = (run << 32 | off)[run >= 0], i[run >= 0]
                lo = np.searchsorted(self.owner_code, code)
                row, nth = spread(np.searchsorted(self.owner_code, code, "right") - lo)
                found.append(distinct_pairs(i[row], self.owner_sig[lo[row] + nth]))
        return distinct_pairs(*map(np.concatenate, zip(*found, strict=True)))


def hinted(items: DataFrame, signatures: DataFrame, idx: CompiledIndex, id_col: str = "item_id", text_col: str = "text", raw_col: str | None = None) -> DataFrame:
    """(id, sig_id): the sieve and the check of what each hit may stand for, in one scalar function.

    Each hit names the signatures of which a whole run lies around it; they are searched in the item at once. So nothing
    is joined, no text is shuffled, native filters go below it, and the cost doesn't grow with all signatures.
    """
    from sigsieve.operators.verify import signature_tests

    spark, token = items.sparkSession, uuid.uuid4().hex
    runs = signature_runs(signatures, idx.params).toArrow().sort_by([("sig_id", "ascending"), ("alt_no", "ascending"), ("run_no", "ascending")])
    hints = Hints(idx, runs)
    also, hints.also = hints.also, None
    shared, named = broadcast_index(spark, idx), spark.sparkContext.broadcast((hints, signature_tests(signatures, also)))
    del runs, hints, also

    @F.arrow_udf(T.ArrayType(T.LongType()))
    def run(raw: pa.Array, text: pa.Array) -> pa.Array:
        index, hints = shared.value, named.value[0]
        test = kept(token, lambda: Tests(named.value[1]))
        data, offsets = column_bytes(raw)
        found = [[] for _ in range(len(raw))]
        for first, own, ends, pos, item, short in hit_groups(index, data, offsets):
            who, sig = hints.pairs(own if index.symbols is None else index.symbols[own], ends, pos, item, short)
            known = test.rows.known(sig)
            who, sig = who[known], sig[known]
            start = np.flatnonzero(np.r_[True, who[1:] != who[:-1]]) if len(who) else []
            for a, z in zip(start, [*start[1:], len(who)], strict=True):
                i = int(who[a])
                found[first + i] = test.all_of(sig[a:z].tolist(), text[first + i].as_py(), own[ends[i] : ends[i + 1]].tobytes())
        return pa.array(found, pa.list_(pa.int64()))

    return items.select(id_col, F.explode(run(F.col(raw_col or text_col), F.col(text_col))).alias("sig_id"))


def sieved(items: DataFrame, idx: CompiledIndex, check: Callable[[pa.Array, pa.Array], pa.Array], id_col: str = "item_id", text_col: str = "text", raw_col: str | None = None) -> DataFrame:
    """(id, sig_id): the sieve and an Arrow engine behind it in one function, so in one worker.

    A worker lets go of a broadcast that its next function doesn't name: as two functions, index and
    engine would be loaded anew for nearly every task. The engine is loaded with the first candidate.
    """
    shared = broadcast_index(items.sparkSession, idx)

    @F.arrow_udf(T.ArrayType(T.LongType()))
    def run(raw: pa.Array, text: pa.Array) -> pa.Array:
        data, offsets = column_bytes(raw)
        at = np.flatnonzero(scan(shared.value, data, offsets))
        ends = np.zeros(len(raw) + 1, np.int32)
        values = pa.array([], pa.int64())
        if len(at):
            found = check(raw.take(pa.array(at)), text.take(pa.array(at)))
            ends[at + 1] = np.diff(found.offsets.to_numpy())
            values = found.flatten()
        return pa.ListArray.from_arrays(pa.array(np.cumsum(ends, dtype=np.int32)), values)

    return items.select(id_col, F.explode(run(F.col(raw_col or text_col), F.col(text_col))).alias("sig_id"))


def hit_groups(idx: CompiledIndex, raw: np.ndarray, offsets: np.ndarray):
    """(first item, bytes, ends, position, item, in a list) of all hits, by runs of about a megabyte of items."""
    for first, last in slices(np.diff(offsets), GROUP_BYTES):
        own, ends, h = raw[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first], Hits()
        scan(idx, own, ends, hits=h)
        if h.position:
            yield first, own, ends, *(np.concatenate(x) for x in (h.position, h.item, h.in_list))


def gram_counts(items: DataFrame, raw_col: str, stored: Windows, b: int = 0) -> np.ndarray:
    """In how many items each of the windows (a gram with its tail) occurs.

    A task adds up one number a window, so items and places stay where they are. Nearly every item has
    some, so places are looked up in one table instead of by leaf and filter, whatever the ``b`` bytes of a gram.
    """
    if not len(stored):
        return np.zeros(0, np.int64)
    lengths = np.unique(stored.size).tolist()
    shared, token = items.sparkSession.sparkContext.broadcast(stored), uuid.uuid4().hex

    def run(batches):
        stored = shared.value
        table = kept(token, stored.table)
        df = np.zeros(len(stored), np.int64)
        for batch in batches:
            raw, offsets = column_bytes(batch.column(0))
            for first, last in slices(np.diff(offsets), GROUP_BYTES):
                own, ends, seen = raw[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first], []
                for n in lengths:
                    for at, no in stored.everywhere(own, n, table):
                        item = np.searchsorted(ends, at, "right") - 1
                        inside = at + n <= ends[item + 1]
                        seen.append(distinct(item[inside] * len(stored) + no[inside]))
                if seen:
                    np.add.at(df, (distinct(np.concatenate(seen)) if len(seen) > 1 else seen[0]) % len(stored), 1)
        some = np.flatnonzero(df)
        for at in range(0, len(some), 100_000):
            own = some[at : at + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(df[own])], ["no", "df"])

    got = items.select(raw_col).mapInArrow(run, "no long, df long").groupBy("no").agg(F.sum("df").alias("df")).toArrow()
    out = np.zeros(len(stored), np.int64)
    out[got["no"].to_numpy()] = got["df"].to_numpy()
    shared.unpersist()
    return out


def segment(items: DataFrame, size: int, overlap: int, raw_col: str = "raw") -> DataFrame:
    """Cuts items into pieces of ``size`` bytes that overlap, so that no gram with tail is cut.

    With ``overlap`` >= b + beta - 1 an item is a candidate if one of its pieces is. Adds
    ``piece``; verification needs the whole item.
    """
    step = size - overlap
    if step < 1:
        raise ValueError("size must exceed overlap")
    n = F.length(raw_col)
    starts = F.sequence(F.lit(0), F.greatest(F.ceil((n - overlap) / F.lit(step)) - 1, F.lit(0)).cast("int"))
    out = items.withColumn("piece", F.explode(starts))
    return out.withColumn(raw_col, F.substring(F.col(raw_col), F.col("piece") * step + 1, F.lit(size)))


def sieve_segments(items: DataFrame, idx: CompiledIndex, size: int, id_col: str = "item_id", raw_col: str = "raw") -> DataFrame:
    """Ids of candidate items found piece by piece, for items too large for one task."""
    pieces = segment(items.select(id_col, raw_col), size, max(idx.params.b + idx.params.beta - 1, 0), raw_col)
    return sieve(pieces, idx, raw_col).select(id_col).distinct()


def sieve_sql(items: DataFrame, entries: DataFrame, id_col: str = "item_id", raw_col: str = "raw", b: int = 2) -> DataFrame:
    """Ids of items that hold an indexed gram with its tail, in built-in operators only.

    The reference plan without Bloom collisions: it explodes every byte position, so it is for
    small data and tests. ``entries``: (gram, tail).
    """
    lengths = [r.n for r in entries.select(F.length("tail").alias("n")).distinct().collect()]
    parts = []
    for n in lengths:
        own = entries.where(F.length("tail") == n).select(F.col("gram").alias("g"), F.col("tail").alias("t"))
        pos = items.where(F.length(raw_col) >= b + n).select(id_col, F.explode(F.expr(f"transform(sequence(1, length({raw_col}) - {b + n - 1}), i -> substring({raw_col}, i, {b + n}))")).alias("q"))
        key = F.concat(F.unhex(F.lpad(F.hex("g"), 2 * b, "0")), F.col("t")).alias("q")
        parts.append(pos.join(F.broadcast(own.select(key)), "q", "left_semi").select(id_col))
    out = parts[0] if parts else items.limit(0).select(id_col)
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.distinct()
