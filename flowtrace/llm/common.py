"""Shared pieces of the training-data operators: skew-proof ranks and hashing kernels.

Rows are told apart by ``row_key`` (a hash of doc_id and text), never by doc_id alone: repeated rows, null ids and
two texts under one id all keep a defined meaning that way.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from flowtrace.plans.scratch import Scratch, local_table

__all__ = ["Scratch", "local_table"]

WHITE = np.zeros(256, dtype=bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BASE = np.uint64(0x9E3779B97F4A7C55)
_U = np.uint64


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame, *keep: str) -> DataFrame:
    """(row_key, doc_id, body binary, *keep); a null text gives a null body."""
    return docs.select(F.xxhash64("doc_id", "text").alias("row_key"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("body"), *keep)


def cells(most: int) -> int:
    """Cells for the rows of a key, if the largest key has ``most`` of them: about a million rows a cell."""
    return max(64, -(-most // 1_000_000))


def running(df: DataFrame, keys: list[str], order: list[Column], value: Column, out: str, salt: Column, spread: int = 64) -> DataFrame:
    """Sum ``out`` of ``value`` over the rows before each row of its ``keys``, in an order that is free between salts and ``order`` within one.

    A key may hold any share of the rows: sums run inside (key, salt) cells, and the cells' totals, a pre-aggregated
    table of at most ``spread`` rows a key, are summed up to give each cell its start.
    """
    cell, tie = f"__{out}_cell", {f"__k_{i}": k for i, k in enumerate(keys)}
    held = df.withColumn(cell, F.pmod(salt, F.lit(spread)).cast("int")).withColumn("__v", value.cast("long"))
    sizes = held.groupBy(*keys, cell).agg(F.sum("__v").alias("__n"))
    first = sizes.select(*[F.col(k).alias(t) for t, k in tie.items()], F.col(cell).alias("__c"), (F.sum("__n").over(Window.partitionBy(*keys).orderBy(cell)) - F.col("__n")).alias("__first"))
    inner = held.withColumn("__r", F.sum("__v").over(Window.partitionBy(*keys, cell).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)) - F.col("__v"))
    on = [F.col(k).eqNullSafe(F.col(t)) for t, k in tie.items()] + [F.col(cell) == F.col("__c")]
    return inner.join(first, on).withColumn(out, F.col("__first") + F.col("__r")).drop(cell, "__v", "__r", "__first", "__c", *tie)


def ranked(df: DataFrame, keys: list[str], order: list[Column], out: str, salt: Column, spread: int = 64) -> DataFrame:
    """Gapless 0-based rank within ``keys``, see ``running``."""
    return running(df, keys, order, F.lit(1), out, salt, spread)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of 64-bit words."""
    x = x ^ (x >> _U(32))
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(29)
    x *= _U(0xA0761D6478BD642F)
    x ^= x >> _U(32)
    return x


def grams(sym: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k consecutive symbols from each position (len - k + 1 of them), by doubling."""
    n = len(sym) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done, power, width, bit = None, 0, sym, 1, k
    base = _BASE
    while bit:
        if bit & 1:
            out = power[:n].copy() if out is None else out * base + power[done : done + n]
            done += width
        bit >>= 1
        if bit:
            with np.errstate(over="ignore"):
                power = power[: len(power) - width] * base + power[width:]
                width *= 2
                base = base * base
    return mix(out)


_POW = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POW[0]) < n:
        size = max(n, 1 << 20)
        inverse = _U(pow(int(_BASE), -1, 1 << 64))
        for i, base in enumerate((_BASE, inverse)):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            _POW[i] = np.cumprod(p, dtype=np.uint64)
    return _POW[0], _POW[1]


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, first byte, end byte) of each word of the texts data[offsets[i]:offsets[i+1]], and words before each text."""
    n = len(data)
    if n == 0:
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), z, z, np.zeros(len(offsets), np.int64)
    ink = ~WHITE[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    starts = np.flatnonzero(ink & np.concatenate(([True], ~ink[:-1] | edge[1:-1])))
    ends = np.flatnonzero(ink & (np.concatenate((~ink[1:], [True])) | edge[1:])) + 1
    power, inverse = _powers(n + 1)
    run = np.empty(n + 1, np.uint64)
    run[0] = 0
    np.cumsum((data.astype(np.uint64) + _U(1)) * power[:n], out=run[1:])
    h = mix((run[ends] - run[starts]) * inverse[starts] + (ends - starts).astype(np.uint64))
    return h, starts, ends, np.searchsorted(starts, offsets)


def slices(batches: Iterator[pa.RecordBatch], most: int = 3 << 20, name: str = "body") -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Small runs of rows with the bytes of column ``name`` and their offsets; a run has over ``most`` bytes only if one text has."""
    for batch in batches:
        body = batch.column(batch.schema.get_field_index(name)).cast(pa.large_binary())
        if not len(body):
            continue
        off = np.frombuffer(body.buffers()[1], np.int64)[body.offset : body.offset + len(body) + 1]
        data = np.frombuffer(body.buffers()[2], np.uint8) if body.buffers()[2] is not None else np.zeros(0, np.uint8)
        at = 0
        while at < len(body):
            to = max(at + 1, int(np.searchsorted(off, off[at] + most, "right")) - 1)
            yield batch.slice(at, to - at), data[off[at] : off[to]], off[at : to + 1] - off[at]
            at = to


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def observed(scratch: Scratch, df: DataFrame, name: str, **figures: Column) -> tuple[DataFrame, dict]:
    """The written table, and aggregates over its rows taken by the job that wrote it."""
    seen = Observation()
    out = scratch.save(df.observe(seen, *[F.coalesce(c, F.lit(0)).alias(k) for k, c in figures.items()]), name)
    return out, seen.get


def joined(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root) for every end of the links (a, b) but the roots; the root is the smallest node connected by them."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    root = np.arange(len(nodes))
    while True:
        rx, ry = root[x], root[y]
        open_ = rx != ry
        if not open_.any():
            break
        x, y = x[open_], y[open_]
        np.minimum.at(root, np.maximum(rx, ry)[open_], np.minimum(rx, ry)[open_])
        while (root[root] != root).any():
            root = root[root]
    own = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[own], nodes[root[own]]


#: Links that a task merges at once; more of them go in turns, which merges less but loses none.
TURN = 1 << 21


#: Places of the bitmap by which rows are thinned: two megabytes, whatever the tables' sizes.
PLACES = 1 << 24


def thinned(rows: DataFrame, wanted: DataFrame, key: str) -> DataFrame:
    """``rows`` less most of those whose key is not in ``wanted``: none that is goes, and the fewer are wanted the fewer others stay.

    Keys of ``wanted`` mark places of a bitmap of fixed size, which alone is broadcast; so rows are thinned before a join moves them.
    """
    place = F.pmod(F.xxhash64(key), F.lit(PLACES))
    bits = wanted.select(place.alias("p")).groupBy(F.shiftright("p", 6).alias("__word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(p & 63 as int))")).alias("__bits"))
    marked = rows.withColumn("__p", place).join(F.broadcast(bits), F.shiftright("__p", 6) == F.col("__word"))  # at most PLACES / 64 rows
    return marked.where("(shiftright(__bits, cast(__p & 63 as int)) & 1) = 1").drop("__p", "__word", "__bits")


def components(scratch: Scratch, links: DataFrame, name: str) -> DataFrame:
    """(node, root) for every node of ``links`` (a, b) but the roots; root is the smallest node connected to it.

    Tasks merge the links they hold and keep one to a root for each node, so what was connected stays so. At first a task takes links
    as they lie, then those with the same larger end, until each node has one smaller neighbour: a forest, whose pointers are then doubled.
    A node with very many neighbours has them under their own keys, but for the few that are smaller.
    """
    spark = scratch.spark
    forest = "node long, root long, merged long"

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(a: np.ndarray, b: np.ndarray, turn: int = 0) -> pa.RecordBatch:
            node, root = joined(a, b)
            order = np.lexsort((b, a))
            same, other = np.diff(a[order]) == 0, np.diff(b[order]) != 0
            twice = np.zeros(len(node), np.int64)
            twice[:1] = turn + int((same & other).sum())  # nodes with a second smaller neighbour; in turns it is not known
            return pa.RecordBatch.from_arrays([pa.array(node), pa.array(root), pa.array(twice)], names=["node", "root", "merged"])

        held, n = [], 0
        for batch in batches:
            x, y = (batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in (0, 1))
            held.append((np.maximum(x, y)[x != y], np.minimum(x, y)[x != y]))
            n += len(held[-1][0])
            if n > TURN:
                yield out(*map(np.concatenate, zip(*held, strict=True)), 1)
                held, n = [], 0
        if n:
            yield out(*map(np.concatenate, zip(*held, strict=True)))

    figures = {"rows": F.count(F.lit(1)), "merged": F.sum("merged")}
    tree, seen = observed(scratch, links.select("a", "b").mapInArrow(merge, forest), f"{name}-0", **figures)
    k, merged = 0, 1
    while merged:
        k += 1
        tasks = max(partitions(spark), 4 * seen["rows"] // TURN)
        tree, seen = observed(scratch, tree.select("node", "root").repartition(tasks, "node").mapInArrow(merge, forest), f"{name}-{k}", **figures)
        merged = seen["merged"]
        scratch.drop(f"{name}-{k - 1}")
    moved = 1
    while moved:
        k += 1
        up = tree.select(F.col("node").alias("root"), F.col("root").alias("over"))
        step = tree.select("node", "root").join(up, "root", "left").select("node", F.coalesce("over", "root").alias("root"), F.col("over").isNotNull().cast("long").alias("merged"))
        tree, seen = observed(scratch, step, f"{name}-{k}", **figures)
        moved = seen["merged"]
        scratch.drop(f"{name}-{k - 1}")
    return spark.read.schema("node long, root long").parquet(f"{scratch.root}/{name}-{k}")
