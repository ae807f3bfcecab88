"""Validation: everything a system sends must be created there or received. All systems in one pass, one anti-join, no loop."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy
from flowtrace.operators.network import Network, lowered
from flowtrace.plans.scratch import Scratch


def _scope(rows: DataFrame, systems: Sequence[str] | DataFrame | None) -> DataFrame:
    if systems is None:
        return rows
    if isinstance(systems, DataFrame):
        return rows.join(systems.select("system_id").distinct(), "system_id", "left_semi")
    return rows.where(F.col("system_id").isin(list(systems)))


def displayed(net: Network, flows: DataFrame | None) -> Network:
    """The network of the displayed flows (src, dst) alone."""
    if flows is None:
        return net
    return Network(net.dims, facts=net.combos().join(flows.select("src", "dst").distinct(), ["src", "dst"], "left_semi").select("src", "dst", *net.dims))


def unexplained(net: Network, systems: Sequence[str] | DataFrame | None = None, flows: DataFrame | None = None) -> DataFrame:
    """(system_id, dims) sent but neither created nor received. ``flows`` (src, dst): only displayed flows count, else all do."""
    net = displayed(net, flows)
    return _scope(net.sent(), systems).join(net.covered(), ["system_id", *net.dims], "left_anti")


def validate(net: Network, systems: Sequence[str] | DataFrame | None = None, flows: DataFrame | None = None) -> DataFrame:
    """(system_id, n_sent, n_unexplained, status); a system that sends nothing passes. With ``flows`` both counts are over these, and systems without one are left out."""
    net = displayed(net, flows)
    bad = unexplained(net, systems).groupBy("system_id").agg(F.count(F.lit(1)).alias("b"))
    sent = _scope(net.sent(), systems).groupBy("system_id").agg(F.count(F.lit(1)).alias("s"))
    every = _scope(net.nodes().select("system_id"), systems)
    out = every.join(sent, "system_id", "left").join(bad, "system_id", "left")
    n = F.coalesce("b", F.lit(0)).cast("long")
    return out.select("system_id", F.coalesce("s", F.lit(0)).cast("long").alias("n_sent"), n.alias("n_unexplained"), F.when(n == 0, "pass").otherwise("fail").alias("status"))


def failing(net: Network) -> DataFrame:
    """(system_id): systems with something unexplained, from rows as stored.

    In a tree two elements are nested or apart, so rows meet where each dimension has one over the other; lifted to the elements above, they
    then share a key on which, dimension by dimension, one of both is not lifted. A sent row is explained if one covered row contains it, and a system
    fails if a sent row meets none. Only the rows left, of systems not failed by then, are lowered to leaves and compared there.
    """
    if net.facts is not None or net.stored is None or not taxonomy.is_forest(net.elements):
        return unexplained(net).select("system_id").distinct()
    dims, rows, scratch = list(net.dims), net.known(), Scratch(net.stored.sparkSession)
    ends = F.array(F.struct(F.col("src").alias("system_id"), (F.col("src") != F.col("dst")).alias("sent")), F.struct(F.col("dst").alias("system_id"), F.lit(False).alias("sent")))
    ends = rows.select(F.explode(F.when(F.col("src") == F.col("dst"), F.slice(ends, 2, 1)).otherwise(ends)).alias("e"), *dims).select("e.*", *dims)
    ends = ends.repartition("system_id").distinct()  # what follows stays in a system's partition
    lifts, up = F.lit(0), taxonomy.closure(net.elements).select("dim", "element_id", "ancestor_id").distinct()
    for i, d in enumerate(dims):
        used = net.stored.select(F.col(d).alias("ancestor_id")).distinct()
        to = scratch.save(up.where(F.col("dim") == d).join(used, "ancestor_id", "left_semi").select(F.col("element_id").alias(d), F.col("ancestor_id").alias(f"up_{d}")), f"up_{d}", release=False)
        ends, lifts = ends.join(to, d), lifts.bitwiseOR(F.when(F.col(d) == F.col(f"up_{d}"), 0).otherwise(1 << i))
    ends = ends.withColumn("lifts", lifts)
    others = F.collect_set(F.when(~F.col("sent"), F.col("lifts"))).over(Window.partitionBy("system_id", *[f"up_{d}" for d in dims]))
    met = ends.withColumn("others", others).where("sent").groupBy("system_id", *dims)
    met = met.agg(F.max(F.array_contains("others", 0)).alias("inside"), F.max(F.exists("others", lambda x: x.bitwiseAND(F.col("lifts")) == 0)).alias("meets")).where("not inside")
    failed = F.max(~F.col("meets")).over(Window.partitionBy("system_id"))
    met = met.withColumn("failed", failed).select("system_id", "failed", *[F.when(~F.col("failed"), F.col(d)).alias(d) for d in dims]).distinct()
    met = scratch.save(met, "met", release=False)
    left = met.where("not failed").select("system_id", *dims)
    covered = rows.select(F.col("dst").alias("system_id"), *dims).join(left.select("system_id").distinct(), "system_id", "left_semi")
    bad = lowered(left, net.elements, dims).join(lowered(covered, net.elements, dims), ["system_id", *dims], "left_anti")
    return met.where("failed").select("system_id").union(bad.select("system_id")).distinct()


def explained_share(net: Network) -> DataFrame:
    """(system_id, n_sent, n_explained): explained share as two whole numbers."""
    return validate(net).where("n_sent > 0").select("system_id", "n_sent", (F.col("n_sent") - F.col("n_unexplained")).alias("n_explained"))


def repair_hints(net: Network) -> DataFrame:
    """(system_id, dims, other_sender): who else sends what a system cannot explain."""
    others = net.sent().withColumnRenamed("system_id", "other_sender")
    return unexplained(net).join(others, list(net.dims)).where("other_sender <> system_id").select("system_id", *net.dims, "other_sender")


def redundant_creation(net: Network, least: int = 2) -> DataFrame:
    """(dims, n_systems): combinations that several systems create."""
    return net.created().groupBy(*net.dims).agg(F.countDistinct("system_id").alias("n_systems")).where(F.col("n_systems") >= least)


def redundant_transmission(net: Network, least: int = 2) -> DataFrame:
    """(system_id, dims, n_systems): combinations that one system gets from several others."""
    fed = net.combos().where("src <> dst").groupBy(F.col("dst").alias("system_id"), *net.dims)
    return fed.agg(F.countDistinct("src").alias("n_systems")).where(F.col("n_systems") >= least)


def redundant_storage(net: Network, least: int = 2) -> DataFrame:
    """(dims, n_systems): combinations that several systems hold, created or received."""
    return net.covered().groupBy(*net.dims).agg(F.countDistinct("system_id").alias("n_systems")).where(F.col("n_systems") >= least)
