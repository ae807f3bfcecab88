"""The network: systems, data flows between them, and what the flows carry.

A flow carries boundary groups; a group has concepts (each with a treatment) and boundary sets (each naming elements of some
boundary dimensions). ``combos`` is the fact table all questions run on: (src, dst, one leaf column a dimension). It is
given, lowered from ``stored`` (the same columns, with elements of any level) or expanded from the groups, once per taxonomy version.
Traces, counts of combinations and failing systems are taken from ``stored`` without lowering all of it.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy
from flowtrace.plans.scratch import Scratch


@dataclass(frozen=True)
class Network:
    dims: tuple[str, ...]  # concept dimension first
    elements: DataFrame | None = None
    systems: DataFrame | None = None
    flows: DataFrame | None = None
    flow_groups: DataFrame | None = None
    group_concepts: DataFrame | None = None
    group_sets: DataFrame | None = None
    facts: DataFrame | None = None
    missing: str = "all"
    version: int = 1
    stored: DataFrame | None = None

    def combos(self) -> DataFrame:
        if self.facts is None and self.stored is not None:
            return lowered(self.stored, self.elements, self.dims)
        return self.facts if self.facts is not None else expand(self)

    def known(self) -> DataFrame:
        """Rows of ``stored`` that stand for a combination: the taxonomy has every element."""
        rows, leaf = self.stored.select("src", "dst", *self.dims), taxonomy.leaves(self.elements)
        for d in self.dims:
            rows = rows.join(leaf.where(F.col("dim") == d).select(F.col("element_id").alias(d)).distinct(), d, "left_semi")
        return rows.select("src", "dst", *self.dims)

    def only(self, *dims: str) -> Network:
        """The network as these dimensions alone show it."""
        if self.facts is None and self.stored is not None:
            return Network(dims, self.elements, self.systems, stored=self.known().select("src", "dst", *dims).distinct())
        return Network(dims, systems=self.systems, facts=self.combos().select("src", "dst", *dims).distinct())

    def created(self) -> DataFrame:
        """(system_id, dims) on reflexive edges."""
        return self.combos().where("src = dst").select(F.col("src").alias("system_id"), *self.dims)

    def sent(self) -> DataFrame:
        return self.combos().where("src <> dst").select(F.col("src").alias("system_id"), *self.dims).distinct()

    def received(self) -> DataFrame:
        return self.combos().where("src <> dst").select(F.col("dst").alias("system_id"), *self.dims).distinct()

    def covered(self) -> DataFrame:
        """Created or received: every edge into a system."""
        return self.combos().select(F.col("dst").alias("system_id"), *self.dims).distinct()

    def nodes(self) -> DataFrame:
        """(system_id, node_type): listed systems and those that edges name."""
        named = self.edges().select(F.col("src").alias("system_id")).union(self.edges().select("dst")).distinct()
        if self.systems is None:
            return named.withColumn("node_type", F.lit(None).cast("string"))
        listed = self.systems.select("system_id", "node_type")
        return listed.unionByName(named.join(listed, "system_id", "left_anti").withColumn("node_type", F.lit(None).cast("string")))

    def edges(self) -> DataFrame:
        if self.facts is None and self.stored is not None:
            return self.known().select("src", "dst").distinct()
        source = self.flows if self.flows is not None and self.facts is None else self.facts
        return source.select("src", "dst").distinct()

    def with_taxonomy(self, elements: DataFrame) -> Network:
        """The same stored flows under another taxonomy: a flow that names a former leaf now means its children."""
        return replace(self, elements=elements, facts=None, version=self.version + 1)

    def oriented(self, direction: str) -> DataFrame:
        """Facts as (node, next, dims): from a system to the ones a trace goes to from it."""
        near, far = {"up": ("dst", "src"), "down": ("src", "dst")}[direction]
        return self.combos().select(F.col(near).alias("node"), F.col(far).alias("next"), *self.dims)


def lowered(rows: DataFrame, elements: DataFrame, dims: Sequence[str]) -> DataFrame:
    """Rows with every dimension lowered to its leaves."""
    leaf, rest = taxonomy.leaves(elements), [c for c in rows.columns if c not in dims]
    for d in dims:
        of = leaf.where(F.col("dim") == d).select(F.col("element_id").alias(d), F.col("leaf_id").alias(f"leaf_{d}"))
        rows = rows.join(of, d).drop(d).withColumnRenamed(f"leaf_{d}", d)
    return rows.select(*rest, *dims).distinct()


def edge_counts(net: Network) -> DataFrame:
    """(src, dst, n_combos, n_concepts): distinct leaf combinations and first-dimension leaves by edge.

    From ``stored``, an element is lowered only on edges that also carry one above or below it; any other stands apart from all the edge's elements
    and counts with as many leaves as it has. All steps after one shuffle by edge stay in its partitions.
    """
    concept = net.dims[0]
    if net.facts is not None or net.stored is None or not taxonomy.is_forest(net.elements):
        return net.combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"), F.countDistinct(concept).alias("n_concepts"))
    tx, scratch = net.elements, Scratch(net.stored.sparkSession)
    leaf = taxonomy.leaves(tx).distinct().groupBy("dim", "element_id").agg(F.count(F.lit(1)).alias("n"), F.collect_list("leaf_id").alias("leaves"))
    above = taxonomy.closure(tx).where(F.col("ancestor_id") != F.col("element_id")).groupBy("dim", "element_id").agg(F.collect_set("ancestor_id").alias("above"))
    kin = scratch.save(leaf.join(above, ["dim", "element_id"], "left").withColumn("above", F.coalesce("above", F.array().cast("array<string>"))), "kin", release=False)
    rows, by = net.stored.select("src", "dst", *net.dims).repartition("src", "dst"), Window.partitionBy("src", "dst")
    for d in net.dims:
        rows = rows.join(kin.where(F.col("dim") == d).select(F.col("element_id").alias(d), F.col("above").alias(f"above_{d}"), (F.col("leaves") != F.array("element_id")).alias(f"inner_{d}")), d)
    rows = rows.withColumns({f"has_above_{d}": F.flatten(F.collect_set(f"above_{d}").over(by)) for d in net.dims} | {f"has_{d}": F.collect_set(F.when(F.col(f"inner_{d}"), F.col(d))).over(by) for d in net.dims})
    meets = {d: F.col(f"inner_{d}") & (F.array_contains(f"has_above_{d}", F.col(d)) | F.coalesce(F.arrays_overlap(f"above_{d}", f"has_{d}"), F.lit(False))) for d in net.dims}
    rows = rows.select("src", "dst", *net.dims, *[meets[d].alias(f"meets_{d}") for d in net.dims])
    for d in net.dims:
        rows = rows.join(kin.where(F.col("dim") == d).select(F.col("element_id").alias(d), F.col("n").alias(f"n_{d}"), "leaves"), d)
        low = F.explode(F.when(F.col(f"meets_{d}"), F.col("leaves")).otherwise(F.array(d))).alias("low")
        rows = rows.select("*", low).withColumn(f"n_{d}", F.when(F.col(f"meets_{d}"), 1).otherwise(F.col(f"n_{d}"))).drop(d, "leaves", f"meets_{d}").withColumnRenamed("low", d)
    rows = rows.groupBy("src", "dst", *net.dims).agg(*[F.first(f"n_{d}").alias(f"n_{d}") for d in net.dims])
    every = F.lit(1)
    for d in net.dims:
        every = every * F.col(f"n_{d}")
    rows = rows.groupBy("src", "dst", concept).agg(F.sum(every).alias("n"), F.first(f"n_{concept}").alias("c"))
    return rows.groupBy("src", "dst").agg(F.sum("n").alias("n_combos"), F.sum("c").alias("n_concepts"))


def from_nested(docs: DataFrame) -> dict[str, DataFrame]:
    """Group documents (group_id, concepts array<struct<element_id,treatment>>, sets array<map<string,array<string>>>) as flat tables."""
    concepts = docs.select("group_id", F.inline("concepts")).select("group_id", "element_id", "treatment")
    sets = docs.select("group_id", F.posexplode("sets").alias("i", "s")).select("group_id", F.concat_ws("/", "group_id", "i").alias("set_id"), F.explode("s").alias("dim", "ids"))
    return {"group_concepts": concepts, "group_sets": sets.select("group_id", "set_id", "dim", F.explode("ids").alias("element_id"))}


def expand(net: Network, missing: str | None = None) -> DataFrame:
    """Leaf combinations of every flow: per set the product of its dimensions' leaves, per group times its concepts' leaves.

    A set that names no element of a dimension is unconstrained there (``all``: every leaf) or gets one reserved leaf (``none``).
    Taxonomies are dimension-sized; their joins are left to the optimizer's size estimates.
    """
    missing = missing or net.missing
    concept, *bounds = net.dims
    leaf = taxonomy.leaves(net.elements)
    every = net.group_concepts.select("group_id").distinct()
    sets = every.join(net.group_sets.select("group_id", "set_id").distinct(), "group_id", "left").withColumn("set_id", F.coalesce("set_id", F.lit("")))  # a group without sets has an open one
    rows = sets
    for d in bounds:  # each dimension's leaves from the sets alone: the plan grows with the number of dimensions, not with its power
        of = leaf.where(F.col("dim") == d)
        named = net.group_sets.where(F.col("dim") == d).select("group_id", "set_id", "element_id")
        lows = named.join(of.drop("dim"), "element_id").select("group_id", "set_id", F.col("leaf_id").alias(d)).distinct()
        open_ = sets.join(lows.select("group_id", "set_id").distinct(), ["group_id", "set_id"], "left_anti")
        if missing == "all":
            open_ = open_.withColumn("dim", F.lit(d)).join(of.select("dim", F.col("leaf_id").alias(d)).distinct(), "dim").drop("dim")
        else:
            open_ = open_.withColumn(d, F.lit(f"∅:{d}"))
        rows = rows.join(lows.unionByName(open_), ["group_id", "set_id"])
    named = net.group_concepts.join(leaf.where(F.col("dim") == concept).drop("dim"), "element_id").select("group_id", F.col("leaf_id").alias(concept)).distinct()
    rows = rows.join(named, "group_id")
    return net.flows.join(net.flow_groups, "flow_id").join(rows, "group_id").select("src", "dst", *net.dims).distinct()


def flow_elements(net: Network) -> DataFrame:
    """Element-level combinations, not lowered to leaves: (src, dst, dims), a missing dimension null."""
    concept, *bounds = net.dims
    rows = net.group_concepts.select("group_id", F.col("element_id").alias(concept)).distinct().join(net.group_sets.select("group_id", "set_id").distinct(), "group_id", "left")
    for d in bounds:
        rows = rows.join(net.group_sets.where(F.col("dim") == d).select("group_id", "set_id", F.col("element_id").alias(d)), ["group_id", "set_id"], "left")
    return net.flows.join(net.flow_groups, "flow_id").join(rows, "group_id").select("src", "dst", *net.dims).distinct()


def flow_treatments(net: Network) -> DataFrame:
    """(src, dst, treatment, n_elements)."""
    used = net.flows.join(net.flow_groups, "flow_id").join(net.group_concepts, "group_id")
    return used.groupBy("src", "dst", "treatment").agg(F.countDistinct("element_id").alias("n_elements"))


TREATMENTS = ("create", "read", "modify", "augment")


def unknown_treatments(net: Network, vocabulary: tuple[str, ...] = TREATMENTS) -> DataFrame:
    """Words outside the vocabulary: reported, never rejected."""
    return net.group_concepts.where(~F.col("treatment").isin(*vocabulary)).select("group_id", "element_id", "treatment")


def compression(net: Network) -> DataFrame:
    """(stored, implied): element rows kept against leaf combinations implied."""
    stored = net.group_concepts.count() + net.group_sets.count()
    return net.combos().agg(F.count(F.lit(1)).alias("implied")).select(F.lit(stored).cast("long").alias("stored"), "implied")


def refreshed(net: Network, elements: DataFrame, changed: list[str]) -> DataFrame:
    """Facts under a changed taxonomy, re-expanding only flows whose groups name a changed element or an ancestor of one."""
    new = net.with_taxonomy(elements)
    dirty = taxonomy.closure(elements).where(F.col("element_id").isin(changed) | F.col("ancestor_id").isin(changed)).select(F.explode(F.array("element_id", "ancestor_id")).alias("element_id")).distinct()
    groups = net.group_concepts.join(dirty, "element_id", "left_semi").select("group_id").union(net.group_sets.join(dirty, "element_id", "left_semi").select("group_id")).distinct()
    flows = net.flows.join(net.flow_groups.join(groups, "group_id", "left_semi").select("flow_id").distinct(), "flow_id", "left_semi")
    pairs = flows.select("src", "dst").distinct()
    same = net.flows.join(pairs, ["src", "dst"], "left_semi")
    scratch = Scratch(elements.sparkSession)
    again = scratch.save(expand(replace(new, flows=same)), "again", release=False)
    return scratch.save(net.combos(), "before", release=False).join(pairs, ["src", "dst"], "left_anti").unionByName(again)
