"""Administration: systems, boundary groups and flows are added, changed and removed; every change is a new network value."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.operators.network import Network


def put_systems(net: Network, rows: DataFrame) -> Network:
    """Adds systems, or replaces those with a known id."""
    kept = net.systems.join(rows.select("system_id"), "system_id", "left_anti").select(*net.systems.columns)
    return replace(net, systems=kept.unionByName(rows.select(*net.systems.columns)), version=net.version + 1)


def remove_systems(net: Network, ids: Sequence[str], cascade: bool = False) -> Network:
    """Refused while flows use a system, unless these go along."""
    used = F.col("src").isin(list(ids)) | F.col("dst").isin(list(ids))
    if not cascade and not net.edges().where(used).isEmpty():
        raise ValueError("systems have flows; remove these or cascade")
    drop = lambda df: df.where(~used) if df is not None else None
    return replace(net, systems=net.systems.where(~F.col("system_id").isin(list(ids))), flows=drop(net.flows), facts=drop(net.facts), version=net.version + 1)


def put_group(net: Network, group_id: str, concepts: DataFrame, sets: DataFrame) -> Network:
    """A group anew from picks; every flow that has it changes with it."""
    c = net.group_concepts.where(F.col("group_id") != group_id).unionByName(concepts.withColumn("group_id", F.lit(group_id)).select(*net.group_concepts.columns))
    s = net.group_sets.where(F.col("group_id") != group_id).unionByName(sets.withColumn("group_id", F.lit(group_id)).select(*net.group_sets.columns))
    return replace(net, group_concepts=c, group_sets=s, facts=None, version=net.version + 1)


def remove_group(net: Network, group_id: str) -> Network:
    cut = lambda df: df.where(F.col("group_id") != group_id)
    return replace(net, group_concepts=cut(net.group_concepts), group_sets=cut(net.group_sets), flow_groups=cut(net.flow_groups), facts=None, version=net.version + 1)


def link(net: Network, flow_id: str, src: str, dst: str, group_ids: Sequence[str]) -> Network:
    spark = net.flows.sparkSession
    flow = spark.range(1).select(F.lit(flow_id).alias("flow_id"), F.lit(src).alias("src"), F.lit(dst).alias("dst"))
    groups = spark.range(1).select(F.lit(flow_id).alias("flow_id"), F.explode(F.array(*[F.lit(g) for g in group_ids])).alias("group_id"))
    base = unlink(net, flow_id)
    return replace(base, flows=base.flows.unionByName(flow), flow_groups=base.flow_groups.unionByName(groups))


def unlink(net: Network, flow_id: str) -> Network:
    cut = lambda df: df.where(F.col("flow_id") != flow_id)
    return replace(net, flows=cut(net.flows), flow_groups=cut(net.flow_groups), facts=None, version=net.version + 1)


def write_version(net: Network, root: str) -> None:
    """Tables of this version below ``root``; facts in two layouts, for traces up and down."""
    for name in ("elements", "systems", "flows", "flow_groups", "group_concepts", "group_sets"):
        if (df := getattr(net, name)) is not None:
            df.write.mode("overwrite").parquet(f"{root}/v{net.version}/{name}")
    for end in ("src", "dst"):
        facts = net.combos()
        facts.repartition(F.col(end), *[F.col(d) for d in net.dims]).sortWithinPartitions(end, *net.dims).write.mode("overwrite").parquet(f"{root}/v{net.version}/facts_by_{end}")


def read_version(spark, root: str, version: int, dims: tuple[str, ...], by: str = "dst") -> Network:
    def table(name: str) -> DataFrame | None:
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{root}/v{version}/{name}")
        there = path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path)
        return spark.read.parquet(f"{root}/v{version}/{name}") if there else None

    parts = {n: table(n) for n in ("elements", "systems", "flows", "flow_groups", "group_concepts", "group_sets")}
    return Network(dims, **parts, facts=table(f"facts_by_{by}"), version=version)
