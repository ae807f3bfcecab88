"""Uniform shuffle into shards of exact sizes, by a hypergeometric communication matrix [native].

1. Rows are dealt to source partitions by a hash, and counted.
2. A matrix of counts (source, shard) is drawn whose row sums are the sources' sizes and whose column sums are the
   shards' exact sizes: the law that a uniform permutation of all rows would give it. It is drawn source by source as
   a multivariate hypergeometric variable, itself drawn shard by shard.
3. Each source permutes its rows locally; the matrix says which stretch of the permuted source goes to which shard.
4. Rows are exchanged and each shard permutes what it received: a row's slot is its rank by a fresh hash.

Only counts reach the driver: one number a source. A source's and a shard's ranks are taken in cells, so neither needs
all its rows in one task.
"""

from __future__ import annotations

import math
import random

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import local_table, ranked

#: Rows that one source partition or one cell of a shard is meant to hold.
ROWS_A_CELL = 200_000


def hypergeometric(rng: random.Random, good: int, bad: int, draws: int) -> int:
    """Number of good ones among ``draws`` taken without return, by inversion around the mean (12 deviations and more)."""
    low, high = max(0, draws - bad), min(draws, good)
    if low >= high:
        return low
    share = good / (good + bad)
    spread = 12 * math.sqrt(max(1.0, draws * share * (1 - share))) + 12
    k = np.arange(max(low, int(draws * share - spread)), min(high, int(draws * share + spread)) + 1, dtype=np.float64)
    if len(k) == 1:
        return int(k[0])
    a = k[:-1]
    steps = np.log(good - a) + np.log(draws - a) - np.log(a + 1) - np.log(bad - draws + a + 1)
    logs = np.concatenate(([0.0], np.cumsum(steps)))
    mass = np.cumsum(np.exp(logs - logs.max()))
    return int(k[min(len(k) - 1, int(np.searchsorted(mass, rng.random() * mass[-1], "right")))])


def communication_matrix(sources: list[int], shards: list[int], seed: int) -> list[list[int]]:
    """Counts with these row and column sums, distributed as under a uniform permutation."""
    rng, left, out = random.Random(seed), list(shards), []
    for size in sources:
        row, todo, rest = [], size, sum(left)
        for have in left:
            rest -= have
            take = hypergeometric(rng, have, rest, todo)
            row.append(take)
            todo -= take
        left = [a - b for a, b in zip(left, row, strict=True)]
        out.append(row)
    return out


def shard(docs: DataFrame, shards: int = 24, seed: int = 17, text: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for every row; law `rows`: shard sizes differ by one row at most.

    A null text counts as no bytes; repeated rows and null ids are dealt like any other; an empty table gives no rows.
    """
    body = F.coalesce(F.col(text).cast("binary"), F.lit("").cast("binary"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(body) + 8).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), F.xxhash64(F.lit(seed), "doc_id", body).alias("__h"))
    total = docs.count()
    sources = max(32, math.ceil(total / ROWS_A_CELL))
    dealt = rows.withColumn("__source", F.pmod(F.xxhash64(F.lit(seed + 1), "__h"), F.lit(sources)))
    counts = {r["__source"]: r["count"] for r in dealt.groupBy("__source").count().collect()}
    held = sorted(counts)
    targets = [total // shards + (j < total % shards) for j in range(shards)]
    matrix = communication_matrix([counts[s] for s in held], targets, seed)
    ends = local_table(docs.sparkSession, [{"s": s, "ends": np.cumsum(row).tolist()} for s, row in zip(held, matrix, strict=True)], "s:bigint,ends:array<bigint>")
    local = ranked(dealt, ["__source"], [F.xxhash64(F.lit(seed + 2), "__h"), F.col("doc_id")], "__rank", F.xxhash64(F.lit(seed + 2), "__h"), 8)
    sent = local.join(ends, F.col("__source") == F.col("s")).withColumn("shard", F.size(F.filter("ends", lambda e: e <= F.col("__rank"))).cast("int"))
    spread = max(32, math.ceil(total / shards / ROWS_A_CELL))
    fresh = F.xxhash64(F.lit(seed + 3), "__h", "__rank")
    out = ranked(sent.drop("s", "ends"), ["shard"], [fresh, F.col("doc_id"), F.col("__rank")], "slot", fresh, spread)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
