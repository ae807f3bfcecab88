"""Reports and measures of a network."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy
from flowtrace.operators.network import Network


def flow_report(net: Network) -> DataFrame:
    """(src, dst, line): one line of text for each flow."""
    sets = [F.array_join(F.array_sort(F.collect_set(d)), ",").alias(d) for d in net.dims]
    by = net.combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n"), *sets)
    body = F.concat_ws("; ", *[F.concat(F.lit(f"{d}="), F.col(d)) for d in net.dims])
    return by.select("src", "dst", F.format_string("%s -> %s: %d combinations; %s", "src", "dst", "n", body).alias("line"))


def cube(net: Network, columns: Sequence[str]) -> DataFrame:
    """Counts by any of ``columns`` (of the facts), with totals; a column that is totalled over is null."""
    return net.combos().cube(*columns).agg(F.count(F.lit(1)).alias("n_flow_combos"), F.countDistinct("src", "dst").alias("n_edges"), F.grouping_id().cast("long").alias("level"))


def network_stats(net: Network) -> DataFrame:
    """(metric, value): sizes of the network, one row a measure."""
    facts = net.combos()
    ends = facts.select(F.explode(F.array("src", "dst")).alias("x"))
    n = lambda df, *c: df.agg(F.countDistinct(*c).alias("v") if c else F.count(F.lit(1)).alias("v"))
    parts = {
        "n_edges": n(facts, "src", "dst"), "n_flow_combos": n(facts), "n_distinct_combos": n(facts, *net.dims),
        "n_reflexive_edges": n(facts.where("src = dst"), "src"), "n_linked_systems": n(ends, "x"), "n_sending_systems": n(facts.where("src <> dst"), "src"),
        **{f"n_leaves_{d}": n(facts, d) for d in net.dims},
    }
    if net.systems is not None:
        parts["n_systems"] = n(net.systems, "system_id")
        parts["n_isolated_systems"] = n(net.systems.join(ends.select(F.col("x").alias("system_id")), "system_id", "left_anti"))
    if net.elements is not None:
        parts["n_elements"] = n(taxonomy.build(net.elements).select("dim", "element_id").distinct())
        parts["n_tiers"] = net.elements.agg(F.max("rank").cast("long").alias("v"))
    out = None
    for name, df in parts.items():
        row = df.select(F.lit(name).alias("metric"), F.col("v").cast("long").alias("value"))
        out = row if out is None else out.unionByName(row)
    return out


def recall(found: DataFrame, truth: DataFrame, key: Sequence[str], name: str) -> DataFrame:
    """(contrast, n_found, n_true, n_both): precision and recall of a contrast as whole numbers."""
    f, t = found.select(*key).distinct(), truth.select(*key).distinct()
    both = f.withColumn("f", F.lit(1)).join(t.withColumn("t", F.lit(1)), list(key), "full_outer")
    return both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.sum(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1).otherwise(0)).cast("long").alias("n_both")).select(F.lit(name).alias("contrast"), "n_found", "n_true", "n_both")


def skew(rows: DataFrame, keys: Sequence[str]) -> DataFrame:
    """(n_keys, n_rows, largest, median): how unevenly rows lie over a partitioning key."""
    by = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return by.agg(F.count(F.lit(1)).alias("n_keys"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_rows"), F.max("n").alias("largest"), F.expr("percentile_disc(0.5) within group (order by n)").cast("long").alias("median"))


def _stages(spark: SparkSession) -> dict[tuple[int, int], Any]:
    sc = spark.sparkContext
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    listed = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), None)
    return {(x.stageId(), x.attemptId()): x for x in (listed.apply(i) for i in range(listed.size()))}


def run_cost(spark: SparkSession, work: Callable[[], Any]) -> dict[str, float]:
    """Seconds, stages, tasks, bytes shuffled and bytes spilled by ``work``, from Spark's own record of stages.

    Stages of other threads that run meanwhile count too. Spark keeps the last stages only (``spark.ui.retainedStages``): measure one
    query at a time.
    """
    known = set(_stages(spark))
    began = time.time()
    work()
    took = time.time() - began
    new = [x for key, x in _stages(spark).items() if key not in known]
    total = lambda name: float(sum(getattr(x, name)() for x in new))
    return {"seconds": took, "stages": float(len(new)), "tasks": total("numCompleteTasks"), "shuffle_bytes": total("shuffleWriteBytes"), "spill_bytes": total("memoryBytesSpilled"), "disk_spill_bytes": total("diskBytesSpilled")}
