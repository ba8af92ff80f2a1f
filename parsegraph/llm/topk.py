"""Exact top-k inner products by Fagin's threshold algorithm.

Vectors are quantised to integers. Candidates are dealt by a hash into blocks of about ``block`` rows, queries into
blocks as well, and each pair of blocks is one task group: its per-dimension sorted lists are walked from the end that
the sign of the query's component favours, in growing strides; new rows are scored in full by random access; the walk
stops when the sum of the best scores still possible in each list is below the k-th score so far. The k best of each
block meet in one small aggregate per query.

Defined cases: a vector that is null, or holds a null or non-finite component, takes no part, as query or candidate, nor
does a row without id; vectors of another length count as padded with zeros; repeated rows are candidates each, and
never candidates for their own id; of several vectors under one id the smallest (in the order of arrays) is the query; fewer than k candidates give what there is.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

K = 5
BLOCK = 8192
QUERY_BLOCK = 4096


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    rows = column.to_pylist()
    out = np.zeros((len(rows), max(map(len, rows), default=0)), np.int64)
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def _top(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    if len(scores) > 4 * k:  # all that reach the k-th score, ties included
        near = scores >= np.partition(scores, len(scores) - k)[len(scores) - k]
        scores, ids = scores[near], ids[near]
    order = np.lexsort((ids, -scores))[:k]
    return scores[order], ids[order]


def threshold_search(query: np.ndarray, own: int, rows: np.ndarray, ids: np.ndarray, order: np.ndarray, k: int, stride: int = 16, floor: float = -np.inf) -> tuple[np.ndarray, np.ndarray, int]:
    """Best k (scores, ids) among rows, and the depth walked. order: for each dimension, row numbers by ascending value.

    floor: a score that k rows elsewhere are known to reach; the walk also stops when nothing here can reach it. Numbers may
    be doubles if all scores are whole numbers below 2 ** 53.
    """
    n, dims = rows.shape
    used = np.flatnonzero(query)
    seen = np.zeros(n, bool)
    best_s, best_i = np.zeros(0, rows.dtype), np.zeros(0, np.int64)
    depth = 0
    lists = np.where(query[used, None] > 0, order[used, ::-1], order[used])
    if len(used) and query[used] @ rows[lists[:, 0], used] < floor:
        return best_s, best_i, 0
    while depth < n:
        to = min(n, depth + stride)
        fresh = np.zeros(n, bool)
        fresh[lists[:, depth:to].ravel() if len(used) else slice(None)] = True
        fresh &= ~seen
        seen |= fresh
        at = np.flatnonzero(fresh)
        scores = rows[at] @ query
        some = ids[at]
        near = (some != own) & (scores >= floor)
        if len(best_s) == k:
            near &= scores >= best_s[-1]
        best_s, best_i = _top(np.concatenate([best_s, scores[near]]), np.concatenate([best_i, some[near]]), k)
        depth, stride = to, stride * 2
        last = query[used] @ rows[lists[:, depth - 1], used] if len(used) else 0
        if len(best_s) == k and last < best_s[-1] or last < floor or seen.all():
            break
    return best_s, best_i, depth


def top_k(vectors: DataFrame, queries: DataFrame, k: int = K, block: int = BLOCK, query_block: int = QUERY_BLOCK, scale: int = 256) -> DataFrame:
    """query_id, rank, vec_id, score for frames that hold vec_id and embedding."""

    def whole(df: DataFrame) -> DataFrame:
        good = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        d = df.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"))
        return d.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & good).select("vec_id", F.transform("embedding", lambda x: F.floor(x * scale).cast("long")).alias("v"))

    asked = whole(queries).groupBy("vec_id").agg(F.min("v").alias("v"))
    rows = whole(vectors)
    n_rows, n_asked = rows.count(), asked.count()
    parts, q_parts = max(1, -(-n_rows // block)), max(1, -(-n_asked // query_block))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = rows.withColumn("c", F.pmod(F.xxhash64("vec_id", "v"), F.lit(parts)).cast("int")).withColumn("q", every(q_parts))
    right = asked.withColumn("q", F.pmod(F.xxhash64("vec_id"), F.lit(q_parts)).cast("int")).withColumn("c", every(parts))

    def search(a: pa.Table, b: pa.Table) -> pa.Table:
        out: dict[str, list] = {"query_id": [], "vec_id": [], "score": []}
        if a.num_rows and b.num_rows:
            floors = b.column("floor").to_pylist() if "floor" in b.column_names else [None] * b.num_rows
            data, ids, asks = _matrix(a.column("v")), a.column("vec_id").to_numpy(), _matrix(b.column("v"))
            dims = max(data.shape[1], asks.shape[1])
            data, asks = (np.pad(x, ((0, 0), (0, dims - x.shape[1]))) for x in (data, asks))
            order = np.argsort(data, axis=0, kind="stable").T.copy()
            if dims * float(np.abs(data).max(initial=0)) * float(np.abs(asks).max(initial=0)) < 2**53:
                data, asks = data.astype(np.float64), asks.astype(np.float64)  # whole numbers stay exact
            for own, q, floor in zip(b.column("vec_id").to_pylist(), asks, floors, strict=True):
                s, i, _ = threshold_search(q, own, data, ids, order, k, floor=-np.inf if floor is None else floor)
                out["query_id"] += [own] * len(s)
                out["vec_id"] += i.tolist()
                out["score"] += [int(x) for x in s.tolist()]
        return pa.table(out, schema=pa.schema([(c, pa.int64()) for c in out]))

    schema = "query_id long, vec_id long, score long"
    both = lambda a, b: a.groupBy("c", "q").cogroup(b.groupBy("c", "q")).applyInArrow(search, schema)
    if parts == 1:
        found = both(left, right)
    else:  # the first block gives every query a score that the walks over the other blocks need not go below
        first = cut(both(left.where("c = 0"), right.where("c = 0")))
        floors = first.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("floor")).where(F.col("n") == k).select(F.col("query_id").alias("vec_id"), "floor")
        found = first.unionByName(both(left.where("c > 0"), right.where("c > 0").join(floors, "vec_id", "left")))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
