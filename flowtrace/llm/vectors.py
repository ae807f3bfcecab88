"""Vector tables: which rows take part, and pairing a stated query set with all rows in blocks."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def usable(rows: DataFrame, zero: bool = True, one_length: bool = True) -> DataFrame:
    """(vec_id, vec array<double>) of rows with an id and finite components only; without ``zero`` also no zero vectors.

    With ``one_length`` only vectors of the most frequent length take part: an index has one.
    """
    vec = F.transform("embedding", lambda x: x.cast("double"))
    good = rows.select(F.col("vec_id").cast("long").alias("vec_id"), vec.alias("vec"))
    fine = F.col("vec_id").isNotNull() & F.col("vec").isNotNull() & (F.size("vec") > 0)
    fine = fine & F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    if not zero:
        fine = fine & F.exists("vec", lambda x: x != 0)
    good = good.where(fine)
    if not one_length:
        return good
    sizes = good.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").limit(1).collect()
    return good.where(F.size("vec") == (sizes[0]["d"] if sizes else 0))


def blocks(rows: DataFrame, n: int, name: str) -> DataFrame:
    return rows.withColumn(name, F.pmod(F.xxhash64("vec_id", F.lit(name)), F.lit(n)).cast("int"))


def dealt(candidates: DataFrame, queries: DataFrame, n_rows: int, n_queries: int, size: int, query_size: int) -> tuple[DataFrame, DataFrame]:
    """Rows (vec_id, vec) and queries (own, want) with columns (cb, qb): each block of rows meets each block of queries once."""
    cbs, qbs = max(1, math.ceil(n_rows / size)), max(1, math.ceil(n_queries / query_size))
    c = blocks(candidates, cbs, "cb").withColumn("qb", F.explode(F.sequence(F.lit(0), F.lit(qbs - 1))))
    q = blocks(queries, qbs, "qb").select(F.col("vec_id").alias("own"), F.col("vec").alias("want"), "qb").withColumn("cb", F.explode(F.sequence(F.lit(0), F.lit(cbs - 1))))
    return c, q


def matrix(column) -> np.ndarray:
    return np.vstack(column.to_numpy()).astype(np.float64) if len(column) else np.zeros((0, 0))
