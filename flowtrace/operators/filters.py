"""Filters in conjunctive form: any of the elements within a dimension, all dimensions together.

An edge element relates to a filter element as match, superset (it stands above) or subset (below). `any` takes all three, `exact`
only match and superset.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy
from flowtrace.operators.network import Network


@dataclass(frozen=True)
class Filter:
    wanted: dict[str, list[str]] = field(default_factory=dict)
    mode: str = "any"  # or exact
    granularity: str = "element"  # or coverage
    correlation: str = "combination"  # or edge
    treatments: list[str] | None = None
    node_types: list[str] | None = None
    name_like: str | None = None


def resolve(elements: DataFrame, f: Filter) -> None:
    """An unknown element is an error."""
    for dim, ids in f.wanted.items():
        known = {r[0] for r in elements.where((F.col("dim") == dim) & F.col("element_id").isin(ids)).select("element_id").distinct().collect()}
        if set(ids) - known:
            raise ValueError(f"no such {dim}: {sorted(set(ids) - known)}")


def related(elements: DataFrame, dim: str, ids: list[str], mode: str) -> DataFrame:
    """(element_id, relation) of the elements of a dimension that relate to any of ``ids`` as the mode allows."""
    c = taxonomy.closure(elements).where(F.col("dim") == dim)
    above = c.where(F.col("element_id").isin(ids)).select(F.col("ancestor_id").alias("element_id"), F.when(F.col("distance") == 0, "match").otherwise("superset").alias("relation"))
    below = c.where(F.col("ancestor_id").isin(ids) & (F.col("distance") > 0)).select("element_id", F.lit("subset").alias("relation"))
    return (above.union(below) if mode == "any" else above).distinct()


def keep_edges(facts: DataFrame, elements: DataFrame, f: Filter, dims: tuple[str, ...]) -> DataFrame:
    """(src, dst) of element-level rows (src, dst, dims) that pass; a null dimension (not named by the set) is unconstrained."""
    if f.granularity == "coverage":
        return _covered(facts, elements, f, dims)
    if f.correlation == "edge":
        out = facts.select("src", "dst").distinct()
        for dim, ids in f.wanted.items():
            out = out.join(_related_rows(facts, elements, dim, ids, f.mode).select("src", "dst").distinct(), ["src", "dst"], "left_semi")
        return out
    return matching_rows(facts, elements, f, dims).select("src", "dst").distinct()


def _related_rows(rows: DataFrame, elements: DataFrame, dim: str, ids: list[str], mode: str) -> DataFrame:
    ok = related(elements, dim, ids, mode).select(F.col("element_id").alias(dim)).distinct()
    return rows.where(F.col(dim).isNotNull()).join(ok, dim, "left_semi").select(*rows.columns).unionByName(rows.where(F.col(dim).isNull()))


def matching_rows(facts: DataFrame, elements: DataFrame, f: Filter, dims: tuple[str, ...]) -> DataFrame:
    """Rows that pass in every dimension at once."""
    for dim, ids in f.wanted.items():
        facts = _related_rows(facts, elements, dim, ids, f.mode)
    return facts


def _covered(facts: DataFrame, elements: DataFrame, f: Filter, dims: tuple[str, ...]) -> DataFrame:
    """Coverage: what an edge's elements cover together, in leaves. `exact` wants all leaves of one filter element, `any` one leaf. Always by edge, whatever the correlation."""
    leaf, out = taxonomy.leaves(elements), facts.select("src", "dst").distinct()
    for dim, ids in f.wanted.items():
        of = leaf.where(F.col("dim") == dim).drop("dim")
        has = facts.where(F.col(dim).isNotNull()).select("src", "dst", F.col(dim).alias("element_id")).distinct().join(of, "element_id").select("src", "dst", "leaf_id").distinct()
        want = of.where(F.col("element_id").isin(ids))
        size = want.groupBy("element_id").agg(F.count(F.lit(1)).alias("n"))
        met = has.join(want, "leaf_id").groupBy("src", "dst", "element_id").agg(F.count(F.lit(1)).alias("m")).join(size, "element_id")
        free = facts.where(F.col(dim).isNull()).select("src", "dst")  # a set that does not name the dimension is unconstrained there
        out = out.join((met.where("m = n") if f.mode == "exact" else met).select("src", "dst").union(free).distinct(), ["src", "dst"], "left_semi")
    return out


def apply(net: Network, f: Filter) -> Network:
    """The network less edges that do not pass, and less systems that thereby lose all edges."""
    if net.elements is not None:
        resolve(net.elements, f)
    facts = net.combos()
    kept = facts
    if f.wanted:
        kept = matching_rows(facts, net.elements, f, net.dims) if (f.granularity, f.correlation) == ("element", "combination") else facts.join(keep_edges(facts, net.elements, f, net.dims), ["src", "dst"], "left_semi")
    if f.treatments is not None:
        from flowtrace.operators.network import flow_treatments

        kept = kept.join(flow_treatments(net).where(F.col("treatment").isin(f.treatments)).select("src", "dst").distinct(), ["src", "dst"], "left_semi")
    systems = net.systems
    if systems is not None and (f.node_types is not None or f.name_like is not None):
        ok = systems
        if f.node_types is not None:
            ok = ok.where(F.col("node_type").isin(f.node_types))
        if f.name_like is not None:
            ok = ok.where(F.col("name").like(f.name_like))
        for end in ("src", "dst"):
            kept = kept.join(ok.select(F.col("system_id").alias(end)), end, "left_semi")
        kept = kept.select("src", "dst", *net.dims)
    visible = visible_systems(kept)
    return replace(net, facts=kept, systems=systems.join(visible, "system_id", "left_semi") if systems is not None else None)


def visible_systems(facts: DataFrame) -> DataFrame:
    return facts.select(F.explode(F.array("src", "dst")).alias("system_id")).distinct()


def hidden_systems(net: Network, f: Filter) -> DataFrame:
    """(system_id) that have edges, but none that passes."""
    return visible_systems(net.combos()).join(visible_systems(apply(net, f).combos()), "system_id", "left_anti")
