"""Contrasts: simpler rules that the methods are held against."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.operators.network import Network
from flowtrace.operators.trace import TraceResult, trace
from flowtrace.operators.validate import failing, validate
from flowtrace.plans.fixpoint import fixpoint
from flowtrace.plans.scratch import Scratch


def reach(net: Network, targets: Sequence[str], direction: str = "up") -> DataFrame:
    """(target, system_id) by topology alone."""
    facts = net.edges().withColumn("any", F.lit("x"))
    return trace(Network(("any",), facts=facts), targets, direction).states.select("target", "system_id").distinct()


def trace_concept_only(net: Network, targets: Sequence[str], direction: str = "up") -> TraceResult:
    """Boundaries ignored: only the concept must survive."""
    c = net.dims[0]
    return trace(net.only(c), targets, direction)


def trace_flat(elements_net: Network, targets: Sequence[str], direction: str = "up") -> TraceResult:
    """Hierarchy-blind: elements as stored must be equal. ``elements_net.facts`` holds elements, not leaves."""
    return trace(elements_net, targets, direction)


def validate_flat(elements_net: Network) -> DataFrame:
    return validate(elements_net)


def trace_pairwise(net: Network, targets: Sequence[str], direction: str = "up", scratch: Scratch | None = None) -> DataFrame:
    """(target, system_id): an edge counts if it shares a combination with the next one; nothing is carried further."""
    dims = list(net.dims)
    scratch = scratch or Scratch(net.combos().sparkSession)
    facts = scratch.save(net.oriented(direction), "facts", release=False)
    # state: an edge (node -> next); the target's own edges first
    first = facts.where(F.col("node").isin(list(targets))).select(F.col("node").alias("target"), "node", "next").distinct().withColumn("hop", F.lit(0))
    follows = facts.select("node", "next", *dims).join(facts.select(F.col("node").alias("next"), F.col("next").alias("after"), *dims), ["next", *dims]).select("node", "next", "after").distinct()
    follows = scratch.save(follows, "follows", release=False)

    def step(newest: DataFrame) -> DataFrame:
        return newest.join(follows, ["node", "next"]).select("target", F.col("next").alias("node"), F.col("after").alias("next"))

    states = fixpoint(first, step, ["target", "node", "next"], scratch).states
    own = states.select("target").distinct().select("target", F.col("target").alias("system_id"))
    return states.select("target", F.col("next").alias("system_id")).union(own).distinct()


def validate_marginal(net: Network) -> DataFrame:
    """(system_id, status): every dimension tested apart, so combinations across are missed."""
    out = net.nodes().select("system_id")
    for d in net.dims:
        bad = failing(net.only(d)).withColumn(f"bad_{d}", F.lit(True))
        out = out.join(bad, "system_id", "left")
    fails = F.coalesce(*[F.col(f"bad_{d}") for d in net.dims], F.lit(False))
    return out.select("system_id", F.when(fails, "fail").otherwise("pass").alias("status"))


def naive_counts(slices: DataFrame) -> DataFrame:
    """Mentions, one a slice (materials) and two a slice (steps)."""
    ends = slices.select(F.explode(F.array("source", "destination")).alias("x")).where("x is not null")
    return slices.agg(F.count("material").alias("material_mentions")).join(F.broadcast(ends.agg(F.count(F.lit(1)).alias("step_mentions"))))


def rigid_levels(rows: DataFrame, levels: Sequence[str]) -> DataFrame:
    """The fixed-depth first model: one column a level; a new level is a new schema."""
    return rows.select(*levels).distinct()


def trace_recursive_sql(net: Network, target: str, max_depth: int = 50, scratch: Scratch | None = None) -> DataFrame:
    """(target, system_id, n_combos) by a recursive query that unites all rows of each level: it has no memory of states met before.

    Every walk is a row, so cycles never end but for ``max_depth``, and Spark's limit of rows of a recursion ends the query
    with an error before that; edges of a system to itself are left out of the walks, as they reach nothing new.
    """
    facts = (scratch or Scratch(net.combos().sparkSession)).save(net.combos(), "facts", release=False)
    cols = ", ".join(net.dims)
    carried = " AND ".join(f"f.{d} = w.{d}" for d in net.dims)
    query = f"""WITH RECURSIVE walk(system_id, {cols}, depth) AS (
        SELECT DISTINCT dst, {cols}, 0 FROM {{facts}} WHERE dst = {{target}}
        UNION ALL SELECT f.src, {", ".join(f"f.{d}" for d in net.dims)}, w.depth + 1 FROM walk w JOIN {{facts}} f ON f.dst = w.system_id AND {carried} WHERE f.src <> f.dst AND w.depth < {{depth}})
        SELECT {{target}} AS target, system_id, count(*) AS n_combos FROM (SELECT DISTINCT system_id, {cols} FROM walk) GROUP BY system_id"""
    return facts.sparkSession.sql(query, facts=facts, target=target, depth=max_depth)


def trace_from_documents(read: Callable[[], Network], targets: Sequence[str], direction: str = "up", scratch: Scratch | None = None) -> DataFrame:
    """(target, system_id, n_combos) with no fact table: every round reads and joins the raw records anew, as one who leafs through documents does."""
    net = read()
    dims = list(net.dims)
    scratch = scratch or Scratch(net.combos().sparkSession)

    def step(newest: DataFrame) -> DataFrame:
        at = newest.select("target", F.col("system_id").alias("node"), *dims)
        return at.join(read().oriented(direction), ["node", *dims]).select("target", F.col("next").alias("system_id"), *dims)

    first = net.oriented(direction).where(F.col("node").isin(list(targets))).select(F.col("node").alias("target"), F.col("node").alias("system_id"), *dims, F.lit(0).alias("hop")).distinct()
    states = fixpoint(first, step, ["target", "system_id", *dims], scratch).states
    return states.groupBy("target", "system_id").agg(F.count(F.lit(1)).alias("n_combos"))
