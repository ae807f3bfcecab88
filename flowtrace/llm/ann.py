"""Nearest neighbours by an inverted file: coarse centroids with product-quantised residuals, and bounds that leave nothing out.

Centroids and code books are fitted on a bounded sample; every row is indexed, with the distance of its code from it. A query first
visits its nearest cells, ranks their rows by asymmetric distances (tables of query to code word) and measures the first of that list
on the original vectors. The k-th distance so found bounds the rest: a row is passed over only where the radius of its cell or
its coded distance less the error of its code shows it to be farther, and all others are measured. So the result does not
depend on how well cells and codes suit the rows. A cell with more rows than a block is split; small cells share a block.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowtrace.llm.common import Scratch
from flowtrace.llm.vectors import matrix, usable

#: Rows that centroids and code books are fitted on, at most.
SAMPLE = 20_000
#: One of so many cells is visited first, for the bound.
FIRST = 16


def squared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum(0, (a * a).sum(1)[:, None] - 2 * a @ b.T + (b * b).sum(1)[None, :])


def k_means(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    k = min(k, len(x))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        near = squared(x, c).argmin(1)
        n = np.bincount(near, minlength=k)
        total = np.zeros_like(c)
        np.add.at(total, near, x)
        c = np.where(n[:, None] > 0, total / np.maximum(n, 1)[:, None], c)
    return c


@dataclass
class Model:
    centroids: np.ndarray
    books: list[np.ndarray]  # one for each group of dimensions
    cuts: list[tuple[int, int]]

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        cell = squared(x, self.centroids).argmin(1)
        rest = x - self.centroids[cell]
        return cell, np.stack([squared(rest[:, a:b], book).argmin(1) for (a, b), book in zip(self.cuts, self.books, strict=True)], 1).astype(np.uint8)


def fit(sample: np.ndarray, cells: int, parts: int = 16, words: int = 256, seed: int = 5) -> Model:
    rng = np.random.default_rng(seed)
    centroids = k_means(sample, cells, 8, rng)
    rest = sample - centroids[squared(sample, centroids).argmin(1)]
    edges = np.linspace(0, sample.shape[1], min(parts, sample.shape[1]) + 1).astype(int)
    cuts = list(zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True))
    return Model(centroids, [k_means(rest[:, a:b], words, 6, rng) for a, b in cuts], cuts)


def asymmetric(m: Model, cell: int, code: np.ndarray) -> Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]]:
    """Squared distances (query, vector) to the coded vectors of one cell, and how far rounding may move them: with the query's residual r and code words b, |r|^2 + sum(|b|^2 - 2rb) over the parts."""
    parts = list(enumerate(zip(m.cuts, m.books, strict=True)))
    norms = [(book * book).sum(1) for book in m.books]
    own = sum(norms[j][code[:, j]] for j, _ in parts)
    most = sum(x.max() for x in norms)

    def about(q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        r = q - m.centroids[cell]
        size = (r * r).sum(1)
        out = size[:, None] + own[None, :]
        for j, ((a, b), book) in parts:
            out -= (2 * r[:, a:b] @ book.T)[:, code[:, j]]  # a query's table of code words, looked up for each vector
        return out, 1e-12 * (size + most)

    return about


def distinct(rows: DataFrame, k: int) -> DataFrame:
    """(first, vec, ids, n) with one row for each vector: the smallest of its row ids, in order, and how many rows it has.

    k rows of other ids than any one id are all that a query can need of a vector; so of k + 1 ids at most k rows each are kept.
    """
    by = rows.groupBy("vec", "vec_id").agg(F.count(F.lit(1)).alias("m"))
    total = by.groupBy("vec").agg(F.sum("m").alias("n"))
    first = by.withColumn("r", F.row_number().over(Window.partitionBy("vec").orderBy("vec_id"))).where(F.col("r") <= k + 1)
    first = first.withColumn("some", F.array_repeat("vec_id", F.least("m", F.lit(k)).cast("int")))
    first = first.groupBy("vec").agg(F.flatten(F.sort_array(F.collect_list("some"))).alias("ids"))
    return first.join(total, "vec").select(F.col("ids")[0].alias("first"), "vec", "ids", "n")


def spread(ids: pd.Series) -> tuple[np.ndarray, np.ndarray]:
    """(row ids, place of their vector) of lists of ids."""
    return np.concatenate(ids.to_numpy()), np.repeat(np.arange(len(ids)), ids.str.len())


def nearest(score: np.ndarray, ids: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """Those k of the places ``at`` with the smallest scores, ties to smaller ids."""
    if len(at) > k:
        at = at[score[at] <= np.partition(score[at], k - 1)[k - 1]]
    return at[np.lexsort((ids[at], score[at]))][:k]


def search(vectors: DataFrame, every: int = 100, k: int = 10, block: int = 8192, sample: int = SAMPLE, first: int = FIRST) -> DataFrame:
    """(query_id, rank, vec_id, score, n_coded, n_reranked) for rows whose vec_id is divisible by ``every`` against all rows; score: Euclidean distance.

    The result is exact. A query's nearest cells, one in ``first`` of all and as many as hold k other rows, give a list by codes, whose head is measured
    and bounds the k-th distance. Then codes rank the vectors of all cells that the bound leaves (``n_coded``), and those whose coded distance,
    less the error of the code and of rounding, is within it are measured on the original vectors (``n_reranked``). Where cells and
    codes do not tell rows apart, more rows are measured. Equal vectors are one from start to end, and stand for their rows in the order of ids.

    Fewer than k other rows: all of them are found. An empty table gives no rows; zero vectors and those with null or
    non-finite components take no part; a repeated id is never a neighbour of itself; of several vectors under one query id the smallest asks.
    """
    spark = vectors.sparkSession
    rows = usable(vectors, zero=False)
    if rows.isEmpty():
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double, n_coded long, n_reranked long")
    scratch = Scratch(spark)
    held = scratch.save(distinct(rows, k), "vectors")
    n = held.count()
    drawn = held.select("first", "vec").orderBy(F.xxhash64("vec", F.lit(11)), "first").limit(sample).toPandas()  # top rows by hash: each task sends at most `sample`
    cells = int(max(1, min(math.sqrt(n), len(drawn) / 4)))  # more cells than a sample can place are no use; large cells are split
    shared = spark.sparkContext.broadcast(fit(matrix(drawn["vec"]), cells))  # cells and code words are parameters, not data

    def index(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                m, x = shared.value, matrix(b["vec"])
                cell, code = m.encode(x)
                words = np.concatenate([book[code[:, j]] for j, book in enumerate(m.books)], 1)
                far = [np.nan_to_num(np.sqrt((y * y).sum(1)), nan=np.inf) for y in (x - m.centroids[cell], x - m.centroids[cell] - words)]
                yield b.assign(cell=cell.astype(np.int32), code=[y.tobytes() for y in code], radius=far[0], error=far[1])

    held = scratch.save(held.mapInPandas(index, "first long, vec array<double>, ids array<long>, n long, cell int, code binary, radius double, error double"), "cells")
    scratch.drop("vectors")
    counts = held.groupBy("cell").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("vectors"), F.min("radius").alias("lo"), F.max("radius").alias("hi")).orderBy("cell").toPandas()
    full, size, hi = counts["cell"].to_numpy(), counts["n"].to_numpy(), counts["hi"].to_numpy()
    lo = np.where(np.isfinite(hi), counts["lo"].to_numpy(), 0)
    parts = np.ceil(counts["vectors"].to_numpy() / block).astype(int)
    start = np.concatenate([[0], np.cumsum(parts)[:-1]])
    bundle = (np.cumsum(np.repeat(counts["vectors"].to_numpy() / parts, parts)) // block).astype(int)  # parts of cells, by the block they go to
    by_cell = lambda values: F.get(F.lit(np.bincount(full, values).astype(int).tolist()), F.col("cell"))
    held = held.withColumn("place", (by_cell(start) + F.pmod(F.xxhash64("vec"), by_cell(parts))).cast("int"))
    held = held.withColumn("bundle", F.get(F.lit(bundle.tolist()), F.col("place")))
    probes, least = max(1, math.ceil(len(full) / first)), 8 * k

    def wanted(b: pd.DataFrame) -> np.ndarray:
        """(query, cell): the nearest cells of a query without a bound, else those that may hold a row within it."""
        q, centres = matrix(b["vec"]), shared.value.centroids[full]
        far = np.sqrt(squared(q, centres))
        if "bound" not in b:
            near = far.argsort(1, kind="stable")
            short = (np.cumsum(size[near], axis=1) < (k + b["mine"].to_numpy())[:, None]).sum(1) + 1
            return near.argsort(1) < np.clip(short, probes, len(full))[:, None]
        slack = 1e-6 * (np.sqrt((q * q).sum(1))[:, None] + np.sqrt((centres * centres).sum(1))[None, :])
        bound = b["bound"].to_numpy()[:, None] + slack
        return ~((far - hi > bound) | (lo - far > bound))

    def visit(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                cell_of = np.repeat(np.arange(len(full)), parts)
                to = [np.unique(bundle[w[cell_of]]) for w in wanted(b)]
                yield b.loc[b.index.repeat([len(x) for x in to])].assign(bundle=np.concatenate(to).astype(np.int32))

    def scan(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        """For each query the k nearest rows it measures in this block, with the numbers of vectors coded and measured."""
        out = []
        if not len(left) or not len(right):
            return pd.DataFrame(out, columns=["query_id", "seen", "measured", "score", "ids"])
        left = left.sort_values("cell", kind="stable", ignore_index=True)
        (ids, of), x, error, cell = spread(left["ids"]), matrix(left["vec"]), left["error"].to_numpy(), left["cell"].to_numpy()
        code = np.frombuffer(b"".join(left["code"]), np.uint8).reshape(len(left), -1)
        some, starts, counts = np.unique(cell, return_index=True, return_counts=True)
        here = list(zip(np.searchsorted(full, some), starts, starts + counts, [asymmetric(shared.value, c, code[a : a + m]) for c, a, m in zip(some, starts, counts, strict=True)], strict=True))
        ends = np.searchsorted(of, np.arange(len(x) + 1))
        sole = np.diff(ends) == 1
        for some in np.array_split(np.arange(len(right)), math.ceil(len(right) / 256)):
            asks = right.iloc[some]
            q, own, goes = matrix(asks["vec"]), asks["vec_id"].to_numpy(), wanted(asks)
            coded = np.full((len(some), len(x)), np.inf)
            loose = np.zeros((len(some), len(x)), bool)
            for c, a, b, about in here:
                to = np.flatnonzero(goes[:, c])
                if len(to):
                    coded[to, a:b], delta = about(q[to])
                    if "bound" in asks:
                        reach = asks["bound"].to_numpy()[to, None] + error[None, a:b]
                        reach = reach + 1e-12 * (np.sqrt((q[to] ** 2).sum(1))[:, None] + np.sqrt((x[a:b] ** 2).sum(1))[None, :])
                        loose[to, a:b] = ~(coded[to, a:b] - delta[:, None] > reach * reach)
                    else:
                        loose[to, a:b] = True
            seen = goes[:, [c for c, *_ in here]] @ counts
            for i in range(len(some)):
                at = np.flatnonzero(loose[i])
                at = at[~(sole[at] & (ids[ends[at]] == own[i]))]
                if "bound" not in asks and len(at) > least:
                    at = at[np.argpartition(coded[i, at], least)[:least]]
                score = np.full(len(x), np.inf)
                score[at] = np.sqrt(((x[at] - q[i]) ** 2).sum(1))
                taken = np.zeros(len(x), bool)
                taken[at] = True
                row = nearest(score[of], ids, np.flatnonzero(taken[of] & (ids != own[i])), k)
                out.append((own[i], int(seen[i]), len(at), score[of[row]], ids[row]))
        return pd.DataFrame(out, columns=["query_id", "seen", "measured", "score", "ids"])

    asked = rows.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("vec").alias("vec"), F.count(F.lit(1)).alias("mine"))
    asked = scratch.save(asked, "asked")
    turns = max(1, math.ceil(asked.count() / 4096))  # a block's queries in groups of bounded size
    laid = held.select("vec", "ids", "cell", "code", "error", "bundle", F.explode(F.sequence(F.lit(0), F.lit(turns - 1))).alias("turn"))

    def met(queries: DataFrame) -> DataFrame:
        kept = [f"{f.name} {f.dataType.simpleString()}" for f in queries.schema]
        sent = queries.mapInPandas(visit, ", ".join([*kept, "bundle int"])).withColumn("turn", F.pmod(F.xxhash64("vec_id"), F.lit(turns)).cast("int"))
        return laid.groupBy("bundle", "turn").cogroup(sent.groupBy("bundle", "turn")).applyInPandas(scan, "query_id long, seen long, measured long, score array<double>, ids array<long>")

    def merge(group: pd.DataFrame) -> pd.DataFrame:
        score, ids = np.concatenate(group["score"].to_numpy()), np.concatenate(group["ids"].to_numpy())
        at = nearest(score, ids, np.arange(len(ids)), k)
        return pd.DataFrame({"query_id": group["query_id"].iloc[0], "rank": np.arange(1, len(at) + 1), "vec_id": ids[at], "score": score[at], "n_coded": int(group["seen"].sum()), "n_reranked": int(group["measured"].sum())})

    bounds = met(asked).groupBy("query_id").agg(F.get(F.sort_array(F.flatten(F.collect_list("score"))), k - 1).alias("bound"))
    bounds = asked.join(bounds.withColumnRenamed("query_id", "vec_id"), "vec_id", "left").withColumn("bound", F.coalesce("bound", F.lit(float("inf"))))
    return met(scratch.save(bounds, "bounds")).groupBy("query_id").applyInPandas(merge, "query_id long, rank int, vec_id long, score double, n_coded long, n_reranked long")
