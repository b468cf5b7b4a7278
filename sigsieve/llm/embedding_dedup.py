"""Embedding near-duplicates by int8 tile products with rigorous error bounds.

Unit vectors are quantised to eight bits with a scale of their own. The integer tile
product, the two scales and the exactly known quantisation residuals bound each true
cosine; only pairs whose bounds leave open on which side of the threshold they are get computed
again, in double precision. So no link is lost and none is added.

Equal vectors are first folded into one representative with a count, so a vector that
holds a third of all rows is compared once. Representatives are dealt into strips of
bounded size and every pair of strips is one task: a vector is shipped once per strip,
not once per pair. A task returns link counts and a star forest of its links, which is
linear in its rows however dense the links are.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigsieve.llm.common import cut
from sigsieve.llm.components import connected_components

SLACK = 1e-5  # float32 rounding of the bound test; widens the candidate set only
BLOCK = 1024


def usable(column) -> F.Column:
    """A vector that takes part: not null, no null or non-finite component, not all zero."""
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))
    return F.coalesce(F.forall(column, finite) & F.exists(column, lambda x: x != 0), F.lit(False))


class Quantised:
    """Unit vectors u = scale * q + residual, with |residual| known."""

    def __init__(self, vectors: np.ndarray):
        top = np.abs(vectors).max(axis=1, keepdims=True)
        self.unit = vectors / top  # no overflow or underflow in the norm
        self.unit /= np.linalg.norm(self.unit, axis=1, keepdims=True)
        self.scale = np.abs(self.unit).max(axis=1) / 127
        q = np.rint(self.unit / self.scale[:, None])
        self.error = np.linalg.norm(self.unit - q * self.scale[:, None], axis=1) + 1e-12
        self.q = q.astype(np.int8)


def link_block(a: Quantised, b: Quantised, ra: slice, rb: slice, threshold: float) -> tuple[np.ndarray, np.ndarray, int]:
    """Row and column numbers of linked pairs of a block, and how many were recomputed.

    Products of int8 values over a chunk of 1,024 components stay below 2**24, so
    float32 holds them exactly and a BLAS product serves as the integer product.
    """
    qa, qb = a.q[ra], b.q[rb]
    product = np.zeros((len(qa), len(qb)), np.float32 if qa.shape[1] <= 1024 else np.float64)
    for k in range(0, qa.shape[1], 1024):
        product += qa[:, k : k + 1024].astype(np.float32) @ qb[:, k : k + 1024].astype(np.float32).T
    # |u.v - su sv q.q| <= eu + (1 + eu) ev, so a product is surely, maybe or surely not a link
    slack = a.error[ra][:, None] + (1 + a.error[ra])[:, None] * b.error[rb]
    scale = np.outer(a.scale[ra], b.scale[rb])
    sure = product >= (threshold + SLACK + slack) / scale
    rows, cols = np.nonzero((product >= (threshold - SLACK - slack) / scale) & ~sure)
    keep = np.einsum("ij,ij->i", a.unit[ra][rows], b.unit[rb][cols]) >= threshold
    more = np.nonzero(sure)
    return np.concatenate([more[0], rows[keep]]), np.concatenate([more[1], cols[keep]]), len(rows)


class Forest:
    """Union of pairs in bulk: every member ends at the smallest of its tree."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def join(self, x: np.ndarray, y: np.ndarray) -> None:
        while True:
            p, q = self.label[x], self.label[y]
            differ = p != q
            if not differ.any():
                return
            x, y, p, q = x[differ], y[differ], p[differ], q[differ]
            np.minimum.at(self.label, np.maximum(p, q), np.minimum(p, q))
            while True:
                up = self.label[self.label]
                if np.array_equal(up, self.label):
                    break
                self.label = up


def _kernel(threshold: float):
    def compare(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        ids = group["id"].to_numpy()
        order = np.argsort(ids)  # so that the smallest index is the smallest id
        ids, copies = ids[order], group["copies"].to_numpy()[order]
        strip, width = group["strip"].to_numpy()[order], len(group["v"][0])
        flat = group["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        both = flat.reshape(-1, width)[order].astype(np.float64)
        low = np.flatnonzero(strip == strip.min())
        high = np.flatnonzero(strip != strip.min())
        i, j = group["i"][0].as_py(), group["j"][0].as_py()
        links, forest = np.zeros(len(ids), np.int64), Forest(len(ids))
        if i != j and not len(high):
            return _rows(ids, links, forest.label)
        a = Quantised(both[low])
        b = a if i == j else Quantised(both[high])
        right = low if i == j else high
        for p in range(0, len(low), BLOCK):
            for q in range(p if i == j else 0, len(right), BLOCK):
                r, c, _ = link_block(a, b, slice(p, p + BLOCK), slice(q, q + BLOCK), threshold)
                if i == j and p == q:
                    upper = r < c
                    r, c = r[upper], c[upper]
                if not len(r):
                    continue
                x, y = low[p + r], right[q + c]
                links += np.bincount(x, weights=copies[y], minlength=len(ids)).astype(np.int64)
                links += np.bincount(y, weights=copies[x], minlength=len(ids)).astype(np.int64)
                forest.join(x, y)
        return _rows(ids, links, forest.label)

    def _rows(ids, links, label):
        some = links > 0
        return pa.table({"id": ids[some], "links": links[some], "root": ids[label][some]})

    return compare


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = 0.9, strip_rows: int = 8192) -> DataFrame:
    """Links, component and representative of every vector: (id, n_links, component_id, kept).

    Rows with a null id take no part and give no row; rows that share an id are one
    vector (the smallest). Null, zero and non-finite vectors link with nothing; vectors
    of different lengths don't link. An empty table gives an empty result. Other columns
    are ignored. ``n_links`` counts other vectors linked directly, copies included.
    """
    # single precision is shipped as such and widened in the task
    kind = "array<float>" if vectors.schema[vector_col].dataType.simpleString() == "array<float>" else "array<double>"
    base = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast(kind).alias("v")).where("id is not null")
    base = base.groupBy("id").agg(F.min("v").alias("v"))
    base = cut(base.withColumn("v", F.when(usable(F.col("v")), F.col("v"))))
    valid = base.where("v is not null")
    classes = cut(valid.groupBy("v").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies")))
    sizes = classes.groupBy(F.size("v").alias("width")).agg(F.count(F.lit(1)).alias("n"), F.max("copies")).collect()  # a row per vector length
    found = None
    for width, n, _ in sizes:
        strips = max(math.ceil(n / strip_rows), min(8, math.ceil(n / 512)))  # some tasks at any size
        dealt = classes.where(F.size("v") == width).select(F.col("rep").alias("id"), "copies", "v", F.pmod(F.xxhash64("rep"), F.lit(strips)).cast("int").alias("strip"))
        others = F.sequence(F.lit(0), F.lit(strips - 1))
        tasks = dealt.withColumn("other", F.explode(others)).select("*", F.least("strip", "other").alias("i"), F.greatest("strip", "other").alias("j"))
        tasks = tasks.repartition(min(strips * (strips + 1) // 2, 100_000), "i", "j")
        part = tasks.groupBy("i", "j").applyInArrow(_kernel(threshold), "id long, links long, root long")
        found = part if found is None else found.union(part)
    out = base.select("id", "v")
    if found is None:
        return out.select(F.col("id").alias(id_col), F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    found = cut(found)
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    parts = connected_components(found, "id", "root")
    reps = classes.join(links, classes.rep == links.id, "left").drop("id").join(parts, F.col("rep") == parts.node, "left")
    reps = reps.select(F.col("v").alias("cv"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    joined = out.join(reps, out.v == reps.cv, "left")
    component = F.coalesce("component_id", "id")
    return joined.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (component == F.col("id")).alias("kept"))
