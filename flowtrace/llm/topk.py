"""Exact top-k by inner product through sorted lists only, without random access.

Each dimension is a list sorted by component. A query reads every list from its better end, in step, to depths that double: after
depth t a row's unread components are bounded by the lists' frontiers from above and by their far ends from below. A query stops when no
row outside its k best lower bounds can reach them. The scores of those k are resolved by reading on, to the depth at which the last
of their components is met; that depth is what ``read`` tells. A query that never stops has read its lists to their ends.

Rows are worked on in blocks, and a block serves many queries at once: with the frontier f of a list read from the top,
"the component if read, else its bound" is max(x, f), so both bounds of all (query, row) pairs are products of matrices.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowtrace.llm.vectors import dealt, matrix, usable

#: Shares of the lists after which bounds are compared.
DEPTHS = (1 / 64, 1 / 32, 1 / 16, 1 / 8, 1 / 4, 1 / 2, 1.0)


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to smaller ids."""
    if len(scores) > k:
        edge = np.partition(scores, len(scores) - k)[len(scores) - k]
        at = np.flatnonzero(scores >= edge)
    else:
        at = np.arange(len(scores))
    return at[np.lexsort((ids[at], -scores[at]))][:k]


def no_random_access(rows: np.ndarray, ids: np.ndarray, queries: np.ndarray, own: np.ndarray, k: int, depths: Iterable[float] = DEPTHS) -> list[tuple[int, np.ndarray, np.ndarray, float]]:
    """(query, places, scores, share of the lists read) for each query; a row whose id is the query's own doesn't count."""
    n, dim = rows.shape
    big = np.abs(rows).max(initial=0) * np.abs(queries).max(initial=0) * dim
    kind = np.float32 if big < 2**24 else np.float64 if big < 2**53 else np.longdouble  # whole numbers stay exact
    rows, queries = rows.astype(kind), queries.astype(kind)
    lists = np.sort(rows, axis=0)
    up, down = np.maximum(queries, 0), np.minimum(queries, 0)
    todo, out = np.arange(len(queries)), []
    for share in depths:
        if not len(todo):
            break
        depth = max(1, min(n, int(np.ceil(n * share))))
        top, bottom = lists[n - depth], lists[depth - 1]
        if depth == n:  # all is read
            upper = lower = queries[todo] @ rows.T
        else:
            upper = up[todo] @ np.maximum(rows, top).T + down[todo] @ np.minimum(rows, bottom).T
            lower = up[todo] @ np.where(rows >= top, rows, lists[0]).T + down[todo] @ np.where(rows <= bottom, rows, lists[-1]).T
        mine = ids[None, :] == own[todo, None]
        upper, lower = np.where(mine, -np.inf, upper), np.where(mine, -np.inf, lower)
        left = []
        for i, q in enumerate(todo):
            some = min(k, int((~mine[i]).sum()))
            if not some:
                continue
            edge = np.partition(lower[i], n - some)[n - some]
            able = np.flatnonzero(upper[i] >= edge)
            if depth < n and len(able) > some:  # outsiders may still qualify
                left.append(q)
                continue
            scores = lower[i][able] if depth == n else rows[able] @ queries[q]  # their components, met by reading on
            at = best(scores, ids[able], some)
            met = able[at] if depth < n else np.zeros(0, int)
            place = np.where(queries[q] > 0, (lists[:, None] > rows[met]).sum(0), np.where(queries[q] < 0, (lists[:, None] < rows[met]).sum(0), 0)) if len(met) else np.zeros(0)
            out.append((q, able[at], scores[at], max(share, (place.max(initial=0) + 1) / n)))
        todo = np.array(left, int)
    return out


def search(vectors: DataFrame, every: int = 50, k: int = 5, scale: int = 256, block: int = 8192, query_block: int = 512) -> DataFrame:
    """(query_id, rank, vec_id, score, read) for rows whose vec_id is divisible by ``every`` against all rows.

    Components are floor(scale * x); ``read`` is the share of the lists of its block that a query had to read for the row. Vectors meet those
    of their own length. Fewer than k other rows: all of them; an empty table: no rows; a repeated id is never a neighbour of itself,
    and of several vectors under one query id the smallest asks.
    """
    rows = usable(vectors, one_length=False).withColumn("vec", F.transform("vec", lambda x: F.floor(x * scale).cast("double")))
    queries = rows.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("vec").alias("vec"))
    n, m = rows.count(), queries.count()
    c, q = dealt(rows, queries, n, m, block, query_block)

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": [], "read": []}).astype({"query_id": "int64", "vec_id": "int64", "score": "int64", "read": "float64"})
        ids, own = left["vec_id"].to_numpy(), right["own"].to_numpy()
        found = no_random_access(matrix(left["vec"]), ids, matrix(right["want"]), own, k)
        return pd.DataFrame({
            "query_id": np.concatenate([np.full(len(at), own[i]) for i, at, _, _ in found]), "vec_id": np.concatenate([ids[at] for _, at, _, _ in found]),
            "score": np.concatenate([s for _, _, s, _ in found]).astype(np.int64), "read": np.concatenate([np.full(len(at), r) for _, at, _, r in found]),
        })

    keys = lambda vec: ["cb", "qb", F.size(vec).alias("dim")]
    near = c.groupBy(*keys("vec")).cogroup(q.groupBy(*keys("want"))).applyInPandas(run, "query_id long, vec_id long, score long, read double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score", "read")
