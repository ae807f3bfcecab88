"""Readers for the three kinds of sources a network starts from: an inventory of systems, flow records copied from documents, taxonomies.

Cells are text as people type it: trimmed, blanks are nulls, and a list cell holds several ids between separators. Each reader returns
network tables; ``unknown`` lists what the records name and the inventory or the taxonomies lack.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy as tx
from flowtrace.operators.network import Network
from flowtrace.operators.triples import T


def _cell(name: str | None) -> Column:
    return F.nullif(F.trim(F.col(name).cast("string")), F.lit("")) if name is not None else F.lit(None).cast("string")


def _list(name: str, by: str) -> Column:
    """The ids of a list cell, once each and in order; a null or blank cell has none."""
    return F.array_sort(F.array_distinct(T.split(by)(F.coalesce(F.col(name).cast("string"), F.lit("")))))


def _of(dim: str) -> Callable[[Column], Column]:
    return lambda x: F.struct(F.lit(dim).alias("dim"), x.alias("element_id"))


def systems(rows: DataFrame, system_id: str, name: str, node_type: str | None = None, description: str | None = None, types: Mapping[str, str] | None = None) -> DataFrame:
    """(system_id, name, node_type, description) of an inventory extract.

    Rows without an id are skipped; of several rows for one id the least name decides, then type and description. ``types`` maps
    words for a type to the words used here, whatever their case.
    """
    kind = T.mapped(dict(types))(_cell(node_type)) if types else _cell(node_type)
    read = rows.select(_cell(system_id).alias("system_id"), _cell(name).alias("name"), kind.alias("node_type"), _cell(description).alias("description")).where("system_id is not null")
    rest = F.struct(F.col("name").isNull().alias("unnamed"), "name", "node_type", "description")
    return read.groupBy("system_id").agg(F.min(rest).alias("r")).select("system_id", "r.name", "r.node_type", "r.description")


def flows(rows: DataFrame, src: str, dst: str, concepts: str, boundaries: Mapping[str, str], treatment: str | None = None, by: str = ";") -> dict[str, DataFrame]:
    """Network tables of flow records: one row says that ``src`` hands ``dst`` the concepts of a cell within the boundaries of other cells.

    A record is one group with one set; records that say the same share a group, and all records of two systems are one flow. A blank
    boundary cell leaves its dimension open. Rows without both ends or without a concept are skipped.
    """
    lists = [_list(concepts, by).alias("c"), *[_list(c, by).alias(f"b_{d}") for d, c in boundaries.items()]]
    read = rows.select(_cell(src).alias("src"), _cell(dst).alias("dst"), _cell(treatment).alias("treatment"), *lists).where("src is not null and dst is not null and size(c) > 0")
    says = F.to_json(F.struct("treatment", "c", *[f"b_{d}" for d in boundaries]), {"ignoreNullFields": "false"})
    read = read.withColumns({"group_id": F.sha2(says, 256), "flow_id": F.to_json(F.array("src", "dst"))})
    groups = read.select("group_id", "treatment", "c", *[f"b_{d}" for d in boundaries]).dropDuplicates(["group_id"])
    named = F.flatten(F.array(*[F.transform(f"b_{d}", _of(d)) for d in boundaries]))
    return {
        "flows": read.select("flow_id", "src", "dst").distinct(),
        "flow_groups": read.select("flow_id", "group_id").distinct(),
        "group_concepts": groups.select("group_id", F.explode("c").alias("element_id"), "treatment"),
        "group_sets": groups.select("group_id", F.concat("group_id", F.lit("/0")).alias("set_id"), F.explode(named).alias("x")).select("group_id", "set_id", "x.dim", "x.element_id"),
    }


def taxonomy(rows: DataFrame, dim: str, levels: Sequence[str] | None = None, element_id: str | None = None, parent_id: str | None = None, name: str | None = None) -> DataFrame:
    """Elements of one dimension, from one column a tier (``levels``, coarsest first) or from rows that name their parent.

    Ranks of the second form follow from the parents: 1 without one, or with one that is not in the rows; elements of a cycle have rank 0,
    which ``taxonomy.lint`` tells.
    """
    if levels is not None:
        return tx.build(tx.from_levels(rows.select(*[_cell(c).alias(c) for c in levels]), dim, list(levels)))
    flat = rows.select(F.lit(dim).alias("dim"), _cell(element_id).alias("element_id"), F.coalesce(_cell(name), _cell(element_id)).alias("name"), F.lit(0).alias("rank"), _cell(parent_id).alias("parent_id")).where("element_id is not null").distinct()
    up = tx.closure(flat).join(flat.select("dim", F.col("element_id").alias("ancestor_id"), F.col("parent_id").alias("above")), ["dim", "ancestor_id"])
    known = flat.select("dim", F.col("element_id").alias("above"), F.lit(True).alias("known")).distinct()
    tops = up.join(known, ["dim", "above"], "left").where("known is null").groupBy("dim", "element_id").agg((F.max("distance") + 1).alias("r"))
    return tx.build(flat.drop("rank").join(tops, ["dim", "element_id"], "left").withColumn("rank", F.coalesce("r", F.lit(0))))


def unknown(net: Network) -> DataFrame:
    """(kind, id): systems that flows name and the inventory lacks, elements that groups name and their taxonomy lacks."""
    ends = net.flows.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    out = ends.join(net.systems.select(F.col("system_id").alias("id")), "id", "left_anti").select(F.lit("system").alias("kind"), "id")
    used = net.group_concepts.select(F.lit(net.dims[0]).alias("dim"), "element_id").unionByName(net.group_sets.select("dim", "element_id")).distinct()
    return out.unionByName(used.join(net.elements, ["dim", "element_id"], "left_anti").select(F.col("dim").alias("kind"), F.col("element_id").alias("id")))
