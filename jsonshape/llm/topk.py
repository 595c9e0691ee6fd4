"""Exact top-k inner products by the threshold algorithm over sorted per-dimension lists.

Candidates and queries are dealt to a grid of cells of bounded size, so neither side is broadcast. In a cell every
dimension has its list of candidates sorted by component. A query goes down its lists (from the large end where its own
component is positive, from the small end where it is negative), scores each candidate at first sight, and stops once
the sum of the components at its depth, times its own, is less than the k-th score: no unseen candidate can enter. Equal
bounds do not stop it, since ties go to the smaller id. The k best of a cell meet those of the others in a window.

Defined results: vectors that are null, empty, or hold null or non-finite components take no part. Vectors meet only
those of their own length. Rows that share an id are one query (the least of their vectors), and none of them is its candidate. Fewer than k
candidates give all. An empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

TOP = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((ids, -scores))[:k]
    return scores[order], ids[order]


def threshold_search(query: np.ndarray, own: int, x: np.ndarray, ids: np.ndarray, order: np.ndarray, lists: np.ndarray, k: int, first_depth: int = 4) -> tuple[np.ndarray, np.ndarray, int]:
    """The k best (score, id) of one query and the depth it went to. order, lists: per dimension, ascending."""
    m, d = x.shape
    seen = np.zeros(m, bool)
    seen[ids == own] = True
    scores, found = np.empty(0, x.dtype), np.empty(0, np.int64)
    down, up = np.flatnonzero(query >= 0), np.flatnonzero(query < 0)
    depth, step = 0, first_depth
    while depth < m:
        end = min(m, depth + step)
        fresh = np.zeros(m, bool)
        fresh[order[m - end : m - depth][:, down]] = True
        fresh[order[depth:end][:, up]] = True
        new = np.flatnonzero(fresh & ~seen)
        seen[new] = True
        scores, found = best(np.concatenate([scores, x[new] @ query]), np.concatenate([found, ids[new]]), k)
        depth, step = end, step * 4
        bound = query[down] @ lists[m - depth, down] + query[up] @ lists[depth - 1, up]
        if len(found) == k and scores[-1] > bound:
            break
    return scores, found, depth


def search(vectors: DataFrame, is_query: Column, k: int = 5, vec_id: str = "vec_id", embedding: str = "embedding", cell_rows: int = 8192, cell_queries: int = 2048) -> DataFrame:
    """query_id, rank, vec_id, score (integer inner product of floor(256 x)) for the rows where `is_query` holds."""
    e = F.col(embedding)
    bad = F.exists(e, lambda v: v.isNull() | F.isnan(v) | (F.abs(v.cast("double")) == float("inf")))
    ints = F.transform(e, lambda v: F.floor(v.cast("double") * 256).cast("long"))
    rows = vectors.where(e.isNotNull() & (F.size(e) > 0) & ~bad & F.col(vec_id).isNotNull()).select(F.col(vec_id).cast("long").alias("vec_id"), ints.alias("v"), F.coalesce(is_query, F.lit(False)).alias("q"))
    n, nq = rows.agg(F.count("*"), F.count_if("q")).first()
    r, s = max(1, -(-n // cell_rows)), max(1, -(-nq // cell_queries))
    cell = F.pmod(F.xxhash64("vec_id"), F.lit(r).cast("long")).alias("r")
    cands = rows.select(F.size("v").alias("d"), cell, F.explode(F.sequence(F.lit(0).cast("long"), F.lit(s - 1).cast("long"))).alias("s"), "vec_id", "v", F.lit(False).alias("q"))
    asks = rows.where("q").groupBy("vec_id").agg(F.min("v").alias("v"), F.lit(True).alias("q")).select(F.size("v").alias("d"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(r - 1).cast("long"))).alias("r"), F.pmod(F.xxhash64("vec_id"), F.lit(s).cast("long")).alias("s"), "vec_id", "v", "q")

    def run(t: pa.Table) -> pa.Table:
        ids = t.column("vec_id").to_numpy()
        x = t.column("v").combine_chunks().flatten().to_numpy().reshape(len(ids), -1)
        q = t.column("q").to_numpy(zero_copy_only=False)
        qx, qi, x, ids = x[q], ids[q], x[~q], ids[~q]
        if not len(x) or not len(qx):
            return TOP.empty_table()
        if int(np.abs(x).max()) * int(np.abs(qx).max()) * x.shape[1] < 1 << 52:
            x, qx = x.astype(float), qx.astype(float)  # exact, and multiplied by BLAS
        order = np.argsort(x, axis=0, kind="stable")
        lists = np.take_along_axis(x, order, axis=0)
        out = [(int(i), *threshold_search(v, i, x, ids, order, lists, k)[:2]) for i, v in zip(qi, qx, strict=True)]
        return pa.table({"query_id": np.concatenate([np.full(len(a), i) for i, a, _ in out]), "vec_id": np.concatenate([b for _, _, b in out]), "score": np.concatenate([a for _, a, _ in out]).astype(np.int64)}, schema=TOP)

    found = cands.unionByName(asks).groupBy("d", "r", "s").applyInArrow(run, "query_id long, vec_id long, score long")
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
