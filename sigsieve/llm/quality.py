"""Quality classifier: random-indexing word vectors, pooled, and a small network.

Random indexing: every word bucket has a sparse random index vector; a word's vector is the
sum of the index vectors of its neighbours over the whole corpus. Buckets are hashes, so the
table has a fixed size; each task adds up its own and only tables are shuffled. A document is
pooled from its words' vectors alone: their mean, their spread, and the mean product, component by
component, of each word's vector with those of the next two (which is how pairs of words are
bound); two layers in numpy turn that into a logit and a temperature, fitted on rows kept aside,
into a calibrated probability.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sigsieve.llm.common import bounded, cut, held_out, random_table, string_bytes, text_batches
from sigsieve.llm.words import WordHasher

BUCKETS, DIMS, SPIKES, WINDOW = 1 << 14, 48, 4, 2
POOL = (2 + WINDOW) * DIMS


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Positions and signs of every bucket's random index vector."""
    r = random_table(BUCKETS * SPIKES, 5).reshape(BUCKETS, SPIKES)
    return (r % np.uint64(DIMS)).astype(np.int64), np.where((r >> np.uint64(40)) & np.uint64(1), 1.0, -1.0)


def _buckets(hashed: np.ndarray) -> np.ndarray:
    return (hashed & np.uint64(BUCKETS - 1)).astype(np.int64)


def _context_sums(batches):
    """One row per bucket seen by the task: its count and the sum of its neighbours' index vectors."""
    hasher, (where, sign) = WordHasher(fold_case=False, symbols=True), index_vectors()
    sums, counts = np.zeros(BUCKETS * DIMS), np.zeros(BUCKETS, np.int64)
    for batch in batches:
        raw, offsets = string_bytes(batch.column("text"))
        for _, _, hashed, at in hasher.runs(raw, offsets):
            w, doc = _buckets(hashed), np.repeat(np.arange(len(at) - 1), np.diff(at))
            counts += np.bincount(w, minlength=BUCKETS)
            for step in range(1, WINDOW + 1):
                same = doc[step:] == doc[:-step]
                a, b = w[:-step][same], w[step:][same]
                for me, other in ((a, b), (b, a)):
                    sums += np.bincount((me[:, None] * DIMS + where[other]).ravel(), weights=sign[other].ravel(), minlength=BUCKETS * DIMS)
    table, some = sums.astype(np.int64).reshape(BUCKETS, DIMS), np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(counts[some]), *[pa.array(table[some, k]) for k in range(DIMS)]], ["bucket", "n", *[f"d{k}" for k in range(DIMS)]])


def word_vectors(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """The table of word vectors of a corpus, rows weighted down by frequency; of fixed size."""
    schema = "bucket long, n long, " + ", ".join(f"d{k} long" for k in range(DIMS))
    parts = docs.select(F.col(text_col).cast("string").alias("text")).mapInArrow(_context_sums, schema)
    got = parts.groupBy("bucket").agg(*[F.sum(c).alias(c) for c in ("n", *[f"d{k}" for k in range(DIMS)])]).toArrow()
    out, n = np.zeros((BUCKETS, DIMS), np.float32), np.zeros(BUCKETS)
    at = got["bucket"].to_numpy()
    raw = np.stack([got[f"d{k}"].to_numpy() for k in range(DIMS)], axis=1).astype(np.float64) if len(at) else np.zeros((0, DIMS))
    raw = np.sign(raw) * np.log1p(np.abs(raw))
    out[at] = raw / np.maximum(np.linalg.norm(raw, axis=1, keepdims=True), 1e-9)
    n[at] = got["n"].to_numpy()
    rare = 1e-3 / (1e-3 + n / max(n.sum(), 1))
    return out * np.sqrt(rare)[:, None].astype(np.float32)


def pooler(spark, table: np.ndarray):
    """Column function: a text's pooled vector; zero for null or wordless texts."""
    shared = spark.sparkContext.broadcast(table)

    @F.arrow_udf(T.ArrayType(T.FloatType()))
    def pool(text: pa.Array) -> pa.Array:
        hasher, vectors = WordHasher(fold_case=False, symbols=True), shared.value
        raw, offsets = string_bytes(text)
        out = np.zeros((len(offsets) - 1, POOL), np.float32)
        for i, j, hashed, at in hasher.runs(raw, offsets, 1 << 18):
            size = np.diff(at)
            some = np.flatnonzero(size)
            if not len(some):
                continue
            v = vectors[_buckets(hashed)]
            mean = np.add.reduceat(v, at[some], axis=0, dtype=np.float64) / size[some, None]
            doc = np.repeat(np.arange(len(size)), size)
            for step in range(1, WINDOW + 1):
                pair = v[:-step] * v[step:]
                pair[doc[:-step] != doc[step:]] = 0
                many = np.flatnonzero(size > step)
                if len(many):  # the last products of a text are zeros, so that texts can be summed whole
                    bound = np.add.reduceat(np.concatenate([pair, np.zeros((step, DIMS), pair.dtype)]), at[many], axis=0, dtype=np.float64)
                    out[i + many, (1 + step) * DIMS : (2 + step) * DIMS] = bound / (size[many, None] - step)
            v *= v
            square = np.add.reduceat(v, at[some], axis=0, dtype=np.float64) / size[some, None]
            out[i + some, :DIMS] = mean
            out[i + some, DIMS : 2 * DIMS] = np.sqrt(np.maximum(square - mean * mean, 0))
        ends = np.arange(len(out) + 1, dtype=np.int32) * POOL
        return pa.ListArray.from_arrays(pa.array(ends), pa.array(out.ravel()))

    return pool


@dataclass
class Network:
    shift: np.ndarray
    spread: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.shift) / self.spread @ self.w1 + self.b1) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        z = np.clip(self.logits(x.astype(np.float64)) / self.temperature, -700, 700)
        return np.where(z >= 0, 1 / (1 + np.exp(-np.abs(z))), np.exp(-np.abs(z)) / (1 + np.exp(-np.abs(z))))


def _loss(z: np.ndarray, y: np.ndarray) -> float:
    return float(np.mean(np.logaddexp(0, z) - y * z))


def fit_network(x: np.ndarray, y: np.ndarray, hidden: int = 32, steps: int = 800, seed: int = 3) -> Network | None:
    """Two layers by Adam on most rows, the temperature on the rest; None without both labels."""
    if len(np.unique(y)) < 2:
        return None
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(y))
    aside = order[: len(y) // 6] if len(y) >= 60 else order
    own = order[len(y) // 6 :] if len(y) >= 60 else order
    x = x.astype(np.float64)
    net = Network(x[own].mean(0), x[own].std(0) + 1e-6, rng.normal(0, x.shape[1] ** -0.5, (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), 0.0)
    xs = (x - net.shift) / net.spread
    p = [net.w1, net.b1, net.w2, np.zeros(1)]
    m, v = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p]
    for t in range(1, steps + 1):
        rows = rng.choice(own, min(512, len(own)), replace=False)
        a, b = xs[rows], y[rows]
        h = np.tanh(a @ p[0] + p[1])
        g = 1 / (1 + np.exp(-np.clip(h @ p[2] + p[3], -50, 50))) - b
        g /= len(rows)
        back = np.outer(g, p[2]) * (1 - h * h)
        grads = [a.T @ back + 1e-4 * p[0], back.sum(0), h.T @ g + 1e-4 * p[2], np.array([g.sum()])]
        for k, d in enumerate(grads):
            m[k] = 0.9 * m[k] + 0.1 * d
            v[k] = 0.999 * v[k] + 0.001 * d * d
            p[k] = p[k] - 0.01 * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    net.w1, net.b1, net.w2, net.b2 = p[0], p[1], p[2], float(p[3][0])
    z = net.logits(x[aside])
    net.temperature = float(min(np.geomspace(0.25, 8, 61), key=lambda c: _loss(z / c, y[aside])))
    return net


def score_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", max_rows: int = 20_000) -> DataFrame:
    """(id, held_out, score, predicted) per row of ``docs``.

    Word vectors come from all texts; labels only from rows that aren't held out, and of those
    at most ``max_rows``, taken by a hash of the id. Null ids aren't held out and have no label;
    an id labelled more than once has the largest label, null labels count as none. Null or
    empty texts are scored as documents without words; without both labels to learn from all
    scores are 0.5. Repeated rows give repeated results; other columns are ignored.
    """
    spark = docs.sparkSession
    text_batches(spark)
    pool = pooler(spark, word_vectors(docs, text_col))
    feats = cut(docs.select(F.col(id_col).cast("long").alias("id"), held_out(id_col).alias("held_out"), pool(F.col(text_col)).alias("x")))
    known = labels.select(F.col(id_col).cast("long").alias("lid"), F.col(label_col).cast("int").alias("y")).where("lid is not null and y is not null").groupBy("lid").agg(F.max("y").alias("y"))
    rows = feats.where("not held_out").join(bounded(cut(known)), F.col("id") == F.col("lid"))
    rows = cut(rows.groupBy("id").agg(F.min("x").alias("x"), F.max("y").alias("y")))
    if (found := rows.count()) > max_rows:  # a hash sample a little below the bound, taken where the rows are
        rows = rows.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < int((1 << 30) * (max_rows - 5 * max_rows**0.5) / found))
    rows = rows.select("id", "x", "y").toArrow().sort_by("id")
    n = rows.num_rows
    x = rows["x"].combine_chunks().flatten().to_numpy().reshape(n, POOL) if n else np.zeros((0, POOL))
    shared = spark.sparkContext.broadcast(fit_network(x, rows["y"].to_numpy().astype(float)))

    @F.arrow_udf(T.DoubleType())
    def probability(x: pa.Array) -> pa.Array:
        if shared.value is None:
            return pa.array(np.full(len(x), 0.5))
        return pa.array(shared.value.probability(x.flatten().to_numpy().reshape(len(x), POOL)))

    out = feats.select(F.col("id").alias(id_col), "held_out", probability("x").alias("score"))
    return out.withColumn("predicted", F.when(F.col("score") >= 0.5, 1).otherwise(0))
