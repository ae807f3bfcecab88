"""Hierarchies of any depth, as rows (dim, element_id, name, rank, parent_id): dimensions and levels are data, never columns."""

from __future__ import annotations

from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from flowtrace.plans.fixpoint import fixpoint
from flowtrace.plans.scratch import Scratch

SCHEMA = "dim string, element_id string, name string, rank int, parent_id string"


def build(rows: DataFrame) -> DataFrame:
    """Elements from (dim, element_id, name, rank, parent_id), checked for the columns and made distinct."""
    want = [x.split()[0] for x in SCHEMA.split(", ")]
    return rows.select(*[F.col(c).cast("int" if c == "rank" else "string").alias(c) for c in want]).distinct()


def from_levels(rows: DataFrame, dim: str, levels: list[str], first_rank: int = 1) -> DataFrame:
    """Elements from a table with one id column a tier, coarsest first."""
    out = None
    for i, level in enumerate(levels):
        parent = F.col(levels[i - 1]) if i else F.lit(None)
        part = rows.where(F.col(level).isNotNull()).select(F.lit(dim).alias("dim"), F.col(level).cast("string").alias("element_id"), F.col(level).cast("string").alias("name"), F.lit(first_rank + i).alias("rank"), parent.cast("string").alias("parent_id")).distinct()
        out = part if out is None else out.unionByName(part)
    return out


#: Closures and leaves written before, by the elements they were made of: one a taxonomy version.
_CLOSURES: WeakKeyDictionary[DataFrame, DataFrame] = WeakKeyDictionary()
_LEAVES: WeakKeyDictionary[DataFrame, DataFrame] = WeakKeyDictionary()


def closure(tx: DataFrame) -> DataFrame:
    """(dim, element_id, ancestor_id, distance), every element its own ancestor at 0, least distances. Runs until no pair is new, whatever the ranks; cycles end too."""
    if tx not in _CLOSURES:
        scratch = Scratch(tx.sparkSession)
        up = scratch.save(tx.where("parent_id is not null").select("dim", F.col("element_id").alias("ancestor_id"), F.col("parent_id").alias("above")).distinct(), "up", release=False)
        own = tx.select("dim", "element_id", F.col("element_id").alias("ancestor_id"), F.lit(0).alias("hop")).distinct()
        step = lambda newest: newest.join(up, ["dim", "ancestor_id"]).select("dim", "element_id", F.col("above").alias("ancestor_id"))
        pairs = fixpoint(own, step, ["dim", "element_id", "ancestor_id"], scratch).states
        _CLOSURES[tx] = pairs.select("dim", "element_id", "ancestor_id", F.col("hop").alias("distance"))
    return _CLOSURES[tx]


def is_forest(tx: DataFrame) -> bool:
    """No element has two parents, so that two elements are nested or share no leaf."""
    return tx.groupBy("dim", "element_id").agg(F.countDistinct("parent_id").alias("n")).where("n > 1").isEmpty()


def childless(tx: DataFrame) -> DataFrame:
    parents = tx.where("parent_id is not null").select("dim", F.col("parent_id").alias("element_id")).distinct()
    return tx.join(parents, ["dim", "element_id"], "left_anti")


def leaves(tx: DataFrame, element_id: str | None = None) -> DataFrame:
    """(dim, element_id, leaf_id): a leaf is an element without children, whatever its rank; a leaf is its own leaf."""
    if tx not in _LEAVES:
        ends = childless(tx).select("dim", "element_id").distinct()
        out = closure(tx).join(ends, ["dim", "element_id"], "left_semi").select("dim", F.col("ancestor_id").alias("element_id"), F.col("element_id").alias("leaf_id"))
        _LEAVES[tx] = Scratch(tx.sparkSession).save(out, "leaves", release=False)
    out = _LEAVES[tx]
    return out.where(F.col("element_id") == element_id) if element_id is not None else out


def children(tx: DataFrame, element_id: str) -> DataFrame:
    return tx.where(F.col("parent_id") == element_id)


def ancestors(tx: DataFrame, element_id: str) -> DataFrame:
    return closure(tx).where((F.col("element_id") == element_id) & (F.col("distance") > 0))


def siblings(tx: DataFrame) -> DataFrame:
    """(dim, rank, parent_id, members, n): elements that share rank and parent."""
    by = tx.groupBy("dim", "rank", "parent_id").agg(F.array_sort(F.collect_set("element_id")).alias("m"))
    return by.select("dim", "rank", "parent_id", F.array_join("m", ",").alias("members"), F.size("m").cast("long").alias("n"))


def intervals(tx: DataFrame) -> DataFrame:
    """(dim, element_id, lo, hi): pre-order numbers; an element lies in another's range if and only if it stands below it."""
    paths = closure(tx).groupBy("dim", "element_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct((-F.col("distance")).alias("d"), "ancestor_id"))), lambda x: x["ancestor_id"]), "\u0001").alias("path"))
    lo = paths.withColumn("lo", F.row_number().over(Window.partitionBy("dim").orderBy("path")))
    below = closure(tx).groupBy("dim", F.col("ancestor_id").alias("element_id")).agg(F.count(F.lit(1)).alias("n"))
    return lo.join(below, ["dim", "element_id"]).select("dim", "element_id", F.col("lo").cast("long").alias("lo"), (F.col("lo") + F.col("n") - 1).cast("long").alias("hi"))


def lint(tx: DataFrame) -> DataFrame:
    """(dim, element_id, problem): two_parents, rank_gap, orphan, cycle, duplicate_name."""
    two = tx.groupBy("dim", "element_id").agg(F.countDistinct("parent_id").alias("n")).where("n > 1").select("dim", "element_id", F.lit("two_parents").alias("problem"))
    up = tx.select("dim", F.col("element_id").alias("parent_id"), F.col("rank").alias("above")).distinct()
    linked = tx.where("parent_id is not null").join(up, ["dim", "parent_id"], "left")
    orphan = linked.where("above is null").select("dim", "element_id", F.lit("orphan").alias("problem"))
    gap = linked.where("above is not null and rank <> above + 1").select("dim", "element_id", F.lit("rank_gap").alias("problem"))
    loops = closure(tx).join(tx.select("dim", F.col("element_id").alias("ancestor_id"), "parent_id"), ["dim", "ancestor_id"]).where("parent_id = element_id").select("dim", "element_id", F.lit("cycle").alias("problem"))
    named = tx.groupBy("dim", "name").agg(F.countDistinct("element_id").alias("n")).where("n > 1").select("dim", "name")
    twice = tx.join(named, ["dim", "name"], "left_semi").select("dim", "element_id", F.lit("duplicate_name").alias("problem"))
    return two.unionByName(gap).unionByName(orphan).unionByName(loops).unionByName(twice).distinct()


def extend(tx: DataFrame, rows: DataFrame) -> DataFrame:
    """New elements as rows; those with a known id replace it (rename, move, new rank). Stored flows stay as they are."""
    return tx.join(rows.select("dim", "element_id").distinct(), ["dim", "element_id"], "left_anti").unionByName(build(rows))


def rename(tx: DataFrame, names: dict[str, str]) -> DataFrame:
    """Elements under other names; ids, and so stored flows, stay."""
    new = F.coalesce(*[F.when(F.col("element_id") == k, F.lit(v)) for k, v in names.items()], F.col("name")) if names else F.col("name")
    return tx.withColumn("name", new)


def move(tx: DataFrame, element_id: str, parent_id: str) -> DataFrame:
    """An element and everything below it under another parent of its dimension; ranks below follow."""
    new = tx.where(F.col("element_id") == parent_id).select("dim", F.col("rank").alias("to")).distinct()
    old = tx.where(F.col("element_id") == element_id).select("dim", F.col("rank").alias("from")).distinct()
    if not closure(tx).where((F.col("element_id") == parent_id) & (F.col("ancestor_id") == element_id)).isEmpty():
        raise ValueError(f"{parent_id} stands below {element_id}")
    below = closure(tx).where(F.col("ancestor_id") == element_id).select("dim", "element_id").distinct()
    shift = below.join(old.join(new, "dim").select("dim", (F.col("to") + 1 - F.col("from")).alias("by")), "dim")
    out = tx.join(shift, ["dim", "element_id"], "left")
    parent = F.when(F.col("by").isNotNull() & (F.col("element_id") == element_id), F.lit(parent_id)).otherwise(F.col("parent_id"))
    return out.select("dim", "element_id", "name", (F.col("rank") + F.coalesce("by", F.lit(0))).alias("rank"), parent.alias("parent_id")).distinct()


def add_dimension(tx: DataFrame, rows: DataFrame) -> DataFrame:
    return extend(tx, rows)


def deepen(tx: DataFrame, finer: DataFrame) -> DataFrame:
    """A further tier: ``finer`` (dim, element_id, parent_id) goes under present elements, one rank down."""
    ranks = tx.select("dim", F.col("element_id").alias("parent_id"), (F.col("rank") + 1).alias("rank")).distinct()
    return extend(tx, finer.join(ranks, ["dim", "parent_id"]).select("dim", "element_id", F.col("element_id").alias("name"), "rank", "parent_id"))


def retire(tx: DataFrame, ids: list[str]) -> DataFrame:
    """Elements and everything below them, taken out."""
    gone = closure(tx).where(F.col("ancestor_id").isin(ids)).select("dim", "element_id").distinct()
    return tx.join(gone, ["dim", "element_id"], "left_anti")


def empty(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], SCHEMA)
