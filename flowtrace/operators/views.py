"""Views of the network: all of it, the surroundings of systems, labels on edges, and where data is."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.operators import filters, taxonomy
from flowtrace.operators.network import Network
from flowtrace.plans.fixpoint import fixpoint
from flowtrace.plans.scratch import Scratch


@dataclass(frozen=True)
class View:
    nodes: DataFrame
    edges: DataFrame


def edge_table(net: Network) -> DataFrame:
    return net.combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"))


def node_table(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(system_id, node_type, n_in, n_out, creates): edges to and from others, and whether there is a reflexive one."""
    out = edges.where("src <> dst").groupBy(F.col("src").alias("system_id")).agg(F.count(F.lit(1)).alias("o"))
    into = edges.where("src <> dst").groupBy(F.col("dst").alias("system_id")).agg(F.count(F.lit(1)).alias("i"))
    own = edges.where("src = dst").select(F.col("src").alias("system_id"), F.lit(True).alias("c"))
    all_ = nodes.join(into, "system_id", "left").join(out, "system_id", "left").join(own, "system_id", "left")
    return all_.select("system_id", "node_type", F.coalesce("i", F.lit(0)).cast("long").alias("n_in"), F.coalesce("o", F.lit(0)).cast("long").alias("n_out"), F.coalesce("c", F.lit(False)).alias("creates"))


def whole(net: Network, include_isolated: bool = True) -> View:
    edges = edge_table(net)
    nodes = net.nodes()
    if not include_isolated:
        nodes = nodes.join(filters.visible_systems(edges), "system_id", "left_semi")
    return View(node_table(edges, nodes), edges)


def around(net: Network, systems: Sequence[str], direction: str = "both", hops: int | None = 1) -> View:
    """Systems within ``hops`` edges (None: any number) up, down or both ways, whatever the edges carry."""
    edges = net.edges()
    spark = edges.sparkSession
    start = net.nodes().where(F.col("system_id").isin(list(systems))).select("system_id", F.lit(0).alias("hop"))
    found = start.select("system_id")
    for way in ("up", "down") if direction == "both" else (direction,):
        near, far = ("dst", "src") if way == "up" else ("src", "dst")

        def step(newest: DataFrame, near: str = near, far: str = far) -> DataFrame:
            return newest.select(F.col("system_id").alias(near)).join(edges, near).select(F.col(far).alias("system_id"))

        found = found.union(fixpoint(start, step, ["system_id"], Scratch(spark), hops).states.select("system_id"))
    ids = found.distinct()
    kept = edge_table(net)
    for end in ("src", "dst"):
        kept = kept.join(ids.select(F.col("system_id").alias(end)), end, "left_semi")
    kept = kept.select("src", "dst", "n_combos")
    return View(node_table(kept, net.nodes().join(ids, "system_id", "left_semi")), kept)


def expand(net: Network, view: View, system: str, direction: str = "both") -> View:
    """The view with a system's neighbours added."""
    more = around(net, [system], direction, 1)
    edges = view.edges.unionByName(more.edges).distinct()
    nodes = view.nodes.select("system_id", "node_type").unionByName(more.nodes.select("system_id", "node_type")).distinct()
    return View(node_table(edges, nodes), edges)


def edge_labels(net: Network, dim: str, rollup: bool = True) -> DataFrame:
    """(src, dst, labels): what an edge carries in a dimension, as leaves or rolled up to the highest elements all of whose leaves are there."""
    has = net.combos().select("src", "dst", F.col(dim).alias("leaf_id")).distinct()
    if rollup:
        leaf = taxonomy.leaves(net.elements).where(F.col("dim") == dim).drop("dim")
        size = leaf.groupBy("element_id").agg(F.count(F.lit(1)).alias("n"))
        full = has.join(leaf, "leaf_id").groupBy("src", "dst", "element_id").agg(F.count(F.lit(1)).alias("m")).join(size, "element_id").where("m = n").select("src", "dst", "element_id")
        up = taxonomy.closure(net.elements).where((F.col("dim") == dim) & (F.col("distance") > 0)).select("element_id", "ancestor_id")
        inside = full.join(up, "element_id").join(full.withColumnRenamed("element_id", "ancestor_id"), ["src", "dst", "ancestor_id"], "left_semi").select("src", "dst", "element_id").distinct()
        has = full.join(inside, ["src", "dst", "element_id"], "left_anti").withColumnRenamed("element_id", "leaf_id")
    return has.groupBy("src", "dst").agg(F.array_join(F.array_sort(F.collect_set("leaf_id")), ",").alias("labels"))


def locate(net: Network, f: filters.Filter) -> DataFrame:
    """(system_id, role, n_combos): who creates, sends or receives data that meets the filter."""
    kept = Network(net.dims, facts=filters.matching_rows(net.combos(), net.elements, f, net.dims))
    out = None
    for role, rows in (("creates", kept.created().distinct()), ("sends", kept.sent()), ("receives", kept.received())):
        part = rows.groupBy("system_id").agg(F.count(F.lit(1)).alias("n_combos")).select("system_id", F.lit(role).alias("role"), "n_combos")
        out = part if out is None else out.unionByName(part)
    return out


def to_graph_json(view: View, limit: int = 20_000) -> str:
    """Nodes and edges for a front end; a view of more rows than ``limit`` is refused, not cut."""
    parts = {}
    for name, rows in (("nodes", view.nodes), ("edges", view.edges)):
        got = rows.limit(limit + 1).collect()
        if len(got) > limit:
            raise ValueError(f"more than {limit} {name}: filter the view first")
        parts[name] = sorted((r.asDict() for r in got), key=lambda r: str(list(r.values())[:2]))
    return json.dumps(parts)


def to_dot(view: View, limit: int = 20_000) -> str:
    g = json.loads(to_graph_json(view, limit))
    lines = [f'  "{n["system_id"]}";' for n in g["nodes"]] + [f'  "{e["src"]}" -> "{e["dst"]}" [label="{e["n_combos"]}"];' for e in g["edges"]]
    return "\n".join(["digraph network {", *lines, "}"])
