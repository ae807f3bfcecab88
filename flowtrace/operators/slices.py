"""Observations of a material at a position: (slice_id, material, seq, source, destination, unchanged)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def build(rows: DataFrame, material: str, step: str, order: list[str]) -> DataFrame:
    """One slice for each row and its follower on the same material; the last one has no destination."""
    by = Window.partitionBy("material").orderBy(*order)
    base = rows.withColumn("material", F.col(material).cast("string")).withColumn("source", F.col(step).cast("string"))
    out = base.withColumn("seq", F.row_number().over(by)).withColumn("destination", F.lead("source").over(by))
    return out.select(F.concat_ws("/", "material", "seq").alias("slice_id"), "material", "seq", "source", "destination", F.coalesce(F.col("source") == F.col("destination"), F.lit(False)).alias("unchanged"))


def unique_counts(slices: DataFrame) -> DataFrame:
    """(n_slices, n_mentions, n_materials, n_steps): a thing seen in many slices counts once."""
    ends = slices.select("material", F.explode(F.array("source", "destination")).alias("x"))
    steps = ends.agg(F.countDistinct("x").alias("n_steps"), F.count("x").alias("n_mentions"))
    return slices.agg(F.count(F.lit(1)).alias("n_slices"), F.countDistinct("material").alias("n_materials")).join(F.broadcast(steps)).select("n_slices", "n_mentions", "n_materials", "n_steps")


def unchanged(slices: DataFrame) -> DataFrame:
    """(source, destination, n, n_unchanged) of hand-offs."""
    return slices.where("destination is not null").groupBy("source", "destination").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("unchanged").cast("long")).alias("n_unchanged"))


def impacted(slices: DataFrame, bad: Column) -> DataFrame:
    """(material, from_seq, n_after): slices from the first bad step of a material on."""
    first = slices.where(bad).groupBy("material").agg(F.min("seq").alias("from_seq"))
    return slices.join(first, "material").where("seq >= from_seq").groupBy("material", "from_seq").agg(F.count(F.lit(1)).alias("n_after"))


def hand_offs(slices: DataFrame) -> DataFrame:
    """(src, dst, n): steps as systems, hand-offs as flows."""
    return slices.where("destination is not null").groupBy(F.col("source").alias("src"), F.col("destination").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
