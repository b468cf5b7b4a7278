"""Near-duplicate documents by SetSketch registers.

A sketch register holds the least of exponentially spread points of a set, truncated to
an integer power of a base: registers merge by maximum and agree with a probability that
grows with Jaccard similarity. The points of one element come from a Poisson process whose
arrivals fall on random registers, so a large set fills a sketch with little more than one
point per element.

1. Documents with equal shingle sets form a class (fingerprint of the sorted set); one
   representative each goes on, so thousands of copies cost one sketch.
2. Bands of registers are bucketed. Of the smallest members of its buckets a document is
   compared with the one that shares most bands, by the joint likelihood of their registers,
   then on full shingle sets.
3. Buckets that still hold several components are examined in pairs of chunks of bounded
   size: registers tell which members have a likely partner in another component, and only
   those bring their sets. A task verifies likely pairs across components, joining as it goes,
   and returns a forest. So no link between components is lost, and neither a bucket's pairs
   nor a set per pair are ever shuffled.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.llm.common import bounded, cut, random_table, splitmix, string_bytes, text_batches, worker_memory
from sigsieve.llm.components import connected_components
from sigsieve.llm.words import WordHasher, shingle_sets

BASE, OFFSET, TOP = 1.001, 8000, 65535
REGISTERS, BAND = 128, 4
CHUNK, CHUNK_SHINGLES = 4096, 500_000  # bounds of a chunk in documents and in shingles
UNLIKELY = 11.0  # log likelihood ratio from which a pair is taken to be below the threshold (4.7 sigma)


def sketch_runs(values: np.ndarray, at: np.ndarray, m: int = REGISTERS) -> np.ndarray:
    """Registers (uint16) of the sets of a run: values[at[d]:at[d+1]] are set d's elements."""
    n = len(at) - 1
    least = np.full(n * m, np.inf)
    doc = np.repeat(np.arange(n), np.diff(at))
    x = np.zeros(len(values))
    bar = np.full(n, np.inf)
    state, step = values.copy(), np.uint64(0x9E3779B97F4A7C15)
    shift, low = np.uint64(64 - int(m).bit_length() + 1), np.uint64((1 << 52) - 1)
    while len(state):
        with np.errstate(over="ignore"):
            state = state + step
        u = splitmix(state)
        x = x - np.log(((u & low).astype(np.float64) + 0.5) / (1 << 52)) / m
        np.minimum.at(least, doc * m + (u >> shift).astype(np.int64), x)
        live = np.zeros(n, bool)
        live[doc] = True
        live = np.flatnonzero(live)
        bar[live] = least.reshape(n, m)[live].max(axis=1)
        go = x <= bar[doc]
        state, x, doc = state[go], x[go], doc[go]
    with np.errstate(divide="ignore"):
        k = np.floor(1 - np.log(least) / np.log(BASE)) + OFFSET
    return np.clip(k, 0, TOP).astype(np.uint16).reshape(n, m)


def band_keys(registers: np.ndarray, band: int = BAND) -> np.ndarray:
    """One 64-bit key per band; bands have different keys for equal values."""
    n, m = registers.shape
    parts = registers.reshape(n, m // band, band).astype(np.uint64)
    mult = random_table(band, 991) | np.uint64(1)
    with np.errstate(over="ignore"):
        key = (parts * mult).sum(axis=2, dtype=np.uint64) + np.arange(1, m // band + 1, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)
    return splitmix(key).view(np.int64)


def _agree(x: np.ndarray) -> np.ndarray:
    """Chance that of two registers the first is larger, by the share of the union only it has."""
    return -np.log1p(-x * (BASE - 1) / BASE) / np.log(BASE)


def likely(equal: np.ndarray, above: np.ndarray, below: np.ndarray, nu: np.ndarray, nv: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Joint maximum-likelihood Jaccard estimate, and whether the threshold can't be ruled out.

    Set sizes are known exactly; the likelihood of the counts of equal, larger and smaller
    registers is evaluated on a grid of similarities.
    """
    if not len(equal):
        return np.zeros(0), np.zeros(0, bool)
    u = (nu / (nu + nv))[:, None]
    v = 1 - u
    most = np.minimum(u / v, v / u)
    grid = np.concatenate([np.linspace(0, threshold, 24, endpoint=False), np.linspace(threshold, 1, 16)])[None, :]
    j = np.minimum(grid, most * (1 - 1e-9))
    p, q = np.clip(_agree(u - v * j), 1e-9, 1), np.clip(_agree(v - u * j), 1e-9, 1)
    score = above[:, None] * np.log(p) + below[:, None] * np.log(q) + equal[:, None] * np.log(np.clip(1 - p - q, 1e-9, 1))
    best = score.argmax(axis=1)
    possible = (most[:, 0] >= threshold - 1e-9) & (score.max(axis=1) - score[:, 24:].max(axis=1) <= UNLIKELY)
    return j[np.arange(len(j)), best], possible


def _sketches(width: int):
    def run(batches):
        worker_memory().clear()
        hasher = WordHasher()
        for batch in batches:
            ids = batch.column("id")
            raw, offsets = string_bytes(batch.column("text"))
            for i, j, hashed, at in hasher.runs(raw, offsets):
                values, ends = shingle_sets(hashed, at, width)
                registers = sketch_runs(values, ends)
                prints = [hashlib.blake2b(values[ends[d] : ends[d + 1]].tobytes(), digest_size=16).digest() for d in range(j - i)]
                yield pa.RecordBatch.from_arrays([ids.slice(i, j - i), pa.array(np.diff(ends)), pa.array(prints, pa.binary()), pa.array([r.tobytes() for r in registers], pa.binary())], ["id", "n", "print", "registers"])

    return run


def _shingles(width: int):
    def run(batches):
        hasher = WordHasher()
        for batch in batches:
            ids = batch.column("id")
            raw, offsets = string_bytes(batch.column("text"))
            for i, j, hashed, at in hasher.runs(raw, offsets):
                values, ends = shingle_sets(hashed, at, width)
                yield pa.RecordBatch.from_arrays([ids.slice(i, j - i), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(values.view(np.int64)))], ["id", "shingles"])

    return run


def _bands(batches):
    for batch in batches:
        raw = b"".join(batch.column("registers").to_pylist())
        keys = band_keys(np.frombuffer(raw, np.uint16).reshape(batch.num_rows, REGISTERS)) if batch.num_rows else np.zeros((0, REGISTERS // BAND), np.int64)
        ends = np.arange(batch.num_rows + 1, dtype=np.int32) * keys.shape[1]
        yield pa.RecordBatch.from_arrays([batch.column("id"), pa.ListArray.from_arrays(pa.array(ends), pa.array(keys.ravel()))], ["id", "keys"])


def _may_link(threshold: float):
    def run(batches):
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(n, REGISTERS) for c in ("ra", "rb"))
            above = (a > b).sum(axis=1)
            equal = (a == b).sum(axis=1)
            _, keep = likely(equal, above, REGISTERS - equal - above, batch.column("na").to_numpy().astype(float), batch.column("nb").to_numpy().astype(float), threshold)
            yield batch.select(["a", "b"]).filter(pa.array(keep))

    return run


def _likely_pairs(group: pa.Table, threshold: float):
    """Likely pairs of different components of one pair of chunks of a bucket, in pieces.

    A pair that shares several bands counts in the first of them only.
    """
    ids, comp, chunk = (group[c].to_numpy() for c in ("id", "comp", "chunk"))
    n, band = group["n"].to_numpy().astype(np.float64), group["band"][0].as_py()
    regs = np.frombuffer(b"".join(group["registers"].to_pylist()), np.uint16).reshape(len(ids), REGISTERS)
    i, j = group["i"][0].as_py(), group["j"][0].as_py()
    left, right = np.flatnonzero(chunk == i), np.flatnonzero(chunk == j)
    for p in range(0, len(left), 64):
        own = left[p : p + 64]
        x, y = np.nonzero((comp[own][:, None] != comp[right]) & (ids[own][:, None] < ids[right] if i == j else True))
        x, y = own[x], right[y]
        ok = np.minimum(n[x], n[y]) >= (threshold - 1e-9) * np.maximum(n[x], n[y])
        x, y = x[ok], y[ok]
        for s in range(0, len(x), 1 << 13):
            xs, ys = x[s : s + (1 << 13)], y[s : s + (1 << 13)]
            same = regs[xs] == regs[ys]
            first = same.reshape(len(xs), -1, BAND).all(axis=2).argmax(axis=1) == band
            xs, ys, same = xs[first], ys[first], same[first]
            equal, above = same.sum(axis=1), (regs[xs] > regs[ys]).sum(axis=1)
            est, keep = likely(equal, above, REGISTERS - equal - above, n[xs], n[ys], threshold)
            yield xs[keep], ys[keep], est[keep]


def _members(threshold: float):
    """Members of a bucket that have a likely partner in another component."""

    def run(group: pa.Table) -> pa.Table:
        hit = np.zeros(group.num_rows, bool)
        for x, y, _ in _likely_pairs(group, threshold):
            hit[x] = hit[y] = True
        return group.select(["key", "id"]).filter(pa.array(hit))

    return run


def _verify_bucket(threshold: float, percent: int):
    """Links between components of one pair of chunks, as a forest: likeliest pairs are verified
    on full sets first, and a pair already joined needs no test."""

    def run(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        ids, comp = group["id"].to_numpy(), group["comp"].to_numpy()
        lists = group["shingles"].combine_chunks()
        ends, flat = lists.offsets.to_numpy(), lists.values.to_numpy().view(np.uint64)  # sorted as such
        node = np.unique(comp, return_inverse=True)[1]
        up = list(range(int(node.max()) + 1))

        def root(k):
            while up[k] != k:
                up[k] = up[up[k]]
                k = up[k]
            return k

        out = []
        for x, y, est in _likely_pairs(group, threshold):
            for k in np.argsort(-est, kind="stable"):
                a, b = int(x[k]), int(y[k])
                p, q = root(int(node[a])), root(int(node[b]))
                if p == q:
                    continue
                sa, sb = flat[ends[a] : ends[a + 1]], flat[ends[b] : ends[b + 1]]
                if len(sa) > len(sb):
                    sa, sb = sb, sa
                at = np.searchsorted(sb, sa)
                at[at == len(sb)] = 0
                common = int((sb[at] == sa).sum())
                if 100 * common >= percent * (len(sa) + len(sb) - common):
                    up[max(p, q)] = min(p, q)
                    out.append((ids[a], ids[b]))
        pairs = np.array(out, np.int64).reshape(-1, 2)
        return pa.table({"a": pairs[:, 0], "b": pairs[:, 1]})

    return run


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 75) -> DataFrame:
    """Near-duplicate classes: (id, n_shingles, component_id, kept).

    Words are runs without ASCII white space, A-Z folded; a document's set holds its distinct
    ``width``-word shingles (a shorter text is one shingle as a whole). Documents with
    100 * |intersection| >= percent * |union| are linked, on full sets; component_id is the
    smallest id reachable. Null or wordless texts have an empty set and link with nothing.
    Rows with a null id take no part; rows that share an id are one document, with the smallest
    class and the largest size of its texts. An empty table gives an empty
    result. Other columns are ignored.
    """
    threshold = percent / 100
    text_batches(docs.sparkSession)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).where("id is not null")
    sk = cut(rows.mapInArrow(_sketches(width), "id long, n long, print binary, registers binary"))
    full = sk.where("n > 0")
    # one representative per distinct set; equal sets have equal registers
    reps = cut(full.groupBy("print", "n").agg(F.min(F.struct("id", "registers")).alias("r")).select("print", "n", F.col("r.id").alias("id"), F.col("r.registers").alias("registers")))
    bands = reps.select("id", "registers").mapInArrow(_bands, "id long, keys array<long>").select("id", F.posexplode("keys").alias("band", "key"))
    hubs = bands.groupBy("key").agg(F.min("id").alias("hub"), F.count(F.lit(1)).alias("members")).where("members > 1")
    shared = cut(bands.join(hubs, "key"))
    wanted = bounded(cut(shared.select("id").distinct()))  # documents that share a band with another
    sketch = cut(reps.select("id", "n", "registers").join(wanted, "id", "left_semi"))
    side = lambda c: sketch.select(F.col("id").alias(c), F.col("n").alias(f"n{c}"), F.col("registers").alias(f"r{c}"))
    close = F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent
    # of a document's hubs the one with most bands in common, then the smallest
    ties = shared.where("id <> hub").groupBy("id", "hub").agg(F.count(F.lit(1)).alias("bands"))
    chosen = cut(ties.groupBy("id").agg(F.max(F.struct("bands", (-F.col("hub")).alias("h"))).alias("best")).select((-F.col("best.h")).alias("a"), F.col("id").alias("b")))
    pairs = chosen.join(side("b"), "b").join(side("a"), "a").where(close).mapInArrow(_may_link(threshold), "a long, b long")
    sets = cut(rows.join(wanted, "id", "left_semi").mapInArrow(_shingles(width), "id long, shingles array<long>"))

    def verified(candidates: DataFrame) -> DataFrame:
        left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa"))
        right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb"))
        common = F.size(F.array_intersect("sa", "sb"))
        both = candidates.join(right, "b").join(left, "a").withColumn("common", common)
        return both.where(F.col("common") * 100 >= (F.size("sa") + F.size("sb") - F.col("common")) * percent).select("a", "b")

    parts = cut(connected_components(verified(pairs), "a", "b"))
    # buckets that still hold several components and a pair that wasn't compared
    member = shared.join(parts, F.col("id") == F.col("node"), "left").join(chosen, F.col("id") == F.col("b"), "left")
    member = member.select("key", "band", "id", F.coalesce("component", "id").alias("comp"), F.expr("id <> hub and (members > 2 or hub <> a)").alias("open"))
    mixed = member.groupBy("key").agg(F.min("comp").alias("x"), F.max("comp").alias("y"), F.count(F.lit(1)).alias("members"), F.bool_or("open").alias("open")).where("x <> y and open").select("key", F.ceil(F.col("members") / CHUNK).cast("int").alias("chunks"))
    member = cut(member.drop("open").join(mixed, "key"))

    def dealt(df: DataFrame) -> DataFrame:
        df = df.withColumn("chunk", F.pmod(F.xxhash64("id"), "chunks").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
        return df.select("*", F.least("chunk", "other").alias("i"), F.greatest("chunk", "other").alias("j")).drop("other", "chunks").groupBy("key", "i", "j")

    hit = cut(dealt(member.join(sketch, "id")).applyInArrow(_members(threshold), "key long, id long").distinct())
    if not hit.isEmpty():
        hit = hit.join(member.drop("chunks"), ["key", "id"]).join(sketch, "id")
        load = hit.groupBy("key").agg(F.ceil(F.greatest(F.count(F.lit(1)) / CHUNK, F.sum("n") / CHUNK_SHINGLES)).cast("int").alias("chunks"))
        found = dealt(hit.join(load, "key").join(sets, "id")).applyInArrow(_verify_bucket(threshold, percent), "a long, b long")
        links = parts.select(F.col("node").alias("a"), F.col("component").alias("b"))
        parts = connected_components(links.union(found), "a", "b")
    rep = reps.join(parts, F.col("id") == F.col("node"), "left").select("print", F.coalesce("component", "id").alias("c"))
    out = sk.join(rep, "print", "left").groupBy("id").agg(F.max("n").alias("n_shingles"), F.min("c").alias("c"))
    component = F.least(F.coalesce("c", "id"), F.col("id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", component.alias("component_id"), (component == F.col("id")).alias("kept"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 75) -> DataFrame:
    """The documents without near-duplicates of a document of smaller id; all columns stay.

    Rows with a null id stay, as they take no part.
    """
    drop = bounded(cut(near_duplicates(docs, id_col, text_col, width, percent).where("not kept").select(F.col(id_col).alias("__dropped"))))
    return docs.join(drop, docs[id_col].cast("long") == F.col("__dropped"), "left_anti")
