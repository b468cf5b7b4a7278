"""Exact top-k inner-product search by exhaustive term-at-a-time accumulation.

A component is a term, a non-zero value its weight. For each term of a block of
queries the posting list (rows with a non-zero weight) is scattered, weighted, into
dense score arrays; the k best of a strip of rows are taken by partition selection and
the strips' lists are merged by a window whose limit is applied before the shuffle.
Both sides are dealt into blocks of bounded size, so neither is ever broadcast.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sigsieve.llm.common import cut

QUERY_BLOCK, ROW_BLOCK = 64, 4096
DENSE = 0.5  # from this share of a block's rows, a posting list is added as a whole array


def accumulate(queries: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Score arrays of a block of queries against a block of rows, term by term."""
    bound = float(np.abs(queries).max(initial=0)) * float(np.abs(rows).max(initial=0)) * queries.shape[1]
    kind = np.int32 if bound < 2**31 else np.int64 if bound < 2**63 else object
    queries, rows = queries.astype(kind), rows.astype(kind)
    scores = np.zeros((len(queries), len(rows)), kind)
    scratch = np.empty_like(scores)
    for t in range(queries.shape[1]):
        weights, column = queries[:, t], np.ascontiguousarray(rows[:, t])
        users, posting = np.flatnonzero(weights), np.flatnonzero(column)
        if not len(users) or not len(posting):
            continue
        if len(posting) >= DENSE * len(column):
            if len(users) >= DENSE * len(weights):
                np.multiply(weights[:, None], column, out=scratch)
                scores += scratch
            else:
                scores[users] += weights[users, None] * column
        else:
            scores[users[:, None], posting] += weights[users, None] * column[posting]
    if kind is object:
        scores = np.clip(scores, -(2**63) + 1, 2**63 - 1)
    return scores.astype(np.int64)


def select_top(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k best scores, ties to the smaller id, best first."""
    if len(scores) > k:
        least = np.partition(scores, len(scores) - k)[len(scores) - k]
        sure = np.flatnonzero(scores > least)
        ties = np.flatnonzero(scores == least)
        if len(ties) > (m := k - len(sure)):
            ties = ties[np.argpartition(ids[ties], m - 1)[:m]]
        chosen = np.concatenate([sure, ties])
    else:
        chosen = np.arange(len(scores))
    return chosen[np.lexsort((ids[chosen], -scores[chosen]))]


def _kernel(k: int):
    def search(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        ids, is_query = group["id"].to_numpy(), group["is_query"].to_numpy(zero_copy_only=False)
        flat = group["w"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
        weights = flat.reshape(len(ids), -1)
        qi, qw, ri, rw = ids[is_query], weights[is_query], ids[~is_query], weights[~is_query]
        order = np.argsort(ri, kind="stable")
        ri, rw = ri[order], rw[order]
        out_q, out_v, out_s = [], [], []
        for p in range(0, len(qi), QUERY_BLOCK):
            own = qi[p : p + QUERY_BLOCK]
            best = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(own)
            for r in range(0, len(ri), ROW_BLOCK):
                block = ri[r : r + ROW_BLOCK]
                scores = accumulate(qw[p : p + QUERY_BLOCK], rw[r : r + ROW_BLOCK])
                for x, q in enumerate(own):
                    line, cand = scores[x], block
                    if (at := np.searchsorted(block, q)) < len(block) and block[at] == q:
                        line, cand = np.delete(line, at), np.delete(block, at)
                    line, cand = np.concatenate([best[x][0], line]), np.concatenate([best[x][1], cand])
                    top = select_top(line, cand, k)
                    best[x] = (line[top], cand[top])
            for q, (s, v) in zip(own, best, strict=True):
                out_q.append(np.full(len(s), q))
                out_v.append(v)
                out_s.append(s)
        join = lambda parts: np.concatenate(parts) if parts else np.zeros(0, np.int64)
        return pa.table({"query_id": join(out_q), "vec_id": join(out_v), "score": join(out_s)})

    return search


def exact_top_k(rows: DataFrame, queries: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 20, scale: float = 64, strip_rows: int = 8192, query_rows: int = 4096) -> DataFrame:
    """The k rows of highest integer inner product for each query: (query_id, rank, vec_id, score).

    Components become floor(scale * x). A query never finds a row of its own id; ties go
    to the smaller id; fewer than k rows give fewer results. Null ids, null vectors and
    vectors with null or non-finite components take no part; rows that share an id are one
    (the smallest vector); only vectors of the same length are compared. Scores beyond a
    long saturate. Empty inputs give an empty result; other columns are ignored.
    """

    def terms(df: DataFrame) -> DataFrame:
        v = F.col(vector_col).cast("array<double>")
        x = df.select(F.col(id_col).cast("long").alias("id"), v.alias("v")).where("id is not null").groupBy("id").agg(F.min("v").alias("v"))
        ok = F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) != float("inf")))
        return x.where(F.col("v").isNotNull() & F.coalesce(ok, F.lit(False))).select("id", F.transform("v", lambda c: F.floor(c * F.lit(float(scale))).cast("long")).alias("w"))

    r, q = cut(terms(rows)), cut(terms(queries))
    n_rows, n_queries = r.count(), q.count()
    strips = max(1, math.ceil(n_rows / strip_rows), min(24, math.ceil(n_rows / 512)))  # some tasks at any size
    blocks = max(1, math.ceil(n_queries / query_rows))
    deal = lambda n: F.pmod(F.xxhash64("id"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    both = r.select("*", F.lit(False).alias("is_query"), every(blocks).alias("b")).withColumn("s", deal(strips)).unionByName(q.select("*", F.lit(True).alias("is_query"), every(strips).alias("s")).withColumn("b", deal(blocks)))
    both = both.withColumn("width", F.size("w")).repartition(min(strips * blocks, 100_000), "b", "s", "width")
    lists = both.groupBy("b", "s", "width").applyInArrow(_kernel(k), "query_id long, vec_id long, score long")
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return lists.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
