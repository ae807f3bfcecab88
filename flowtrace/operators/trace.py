"""Tracing: which systems, up or down, carry combinations that reach the target along one path.

The carried set of a path is the intersection of what its edges carry; it is not empty exactly if one combination lies on every edge,
and a walk that carries a combination contains a simple path that does. So traced systems are reachability per combination:
states (target, system, combination), grown set at a time. An equi-join on (system, combination) is the intersection.

Before the rounds the facts are cut down to the combinations of the seed, as no other can enter later. Facts stored by elements are
not lowered: a round joins the newest states on all elements that stand over them, and only states are leaf combinations.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowtrace.functions.codec import Codec, numbered
from flowtrace.operators import taxonomy
from flowtrace.operators.network import Network, lowered
from flowtrace.plans.fixpoint import Rounds, fixpoint
from flowtrace.plans.scratch import Scratch


@dataclass
class TraceResult:
    """``states``: target, system_id, dims, hop. ``facts``: (node, next, dims) that the trace ran on."""

    net: Network
    direction: str
    states: DataFrame
    facts: DataFrame
    rounds: Rounds

    @property
    def dims(self) -> tuple[str, ...]:
        return self.net.dims

    def nodes(self) -> DataFrame:
        """(target, system_id, hop, n_combos, is_creator, is_terminal): creators have a reflexive edge with a traced combination, terminals are fed by no other system with one."""
        own = self.states.groupBy("target", "system_id").agg(F.min("hop").alias("hop"), F.count(F.lit(1)).alias("n_combos"))
        on = self.states.select("target", F.col("system_id").alias("node"), *self.dims).join(self.facts, ["node", *self.dims])
        flags = on.groupBy("target", F.col("node").alias("system_id")).agg(F.max(F.col("next") == F.col("node")).alias("c"), F.max(F.col("next") != F.col("node")).alias("fed"))
        out = own.join(flags, ["target", "system_id"], "left")
        return out.select("target", "system_id", "hop", "n_combos", F.coalesce("c", F.lit(False)).alias("is_creator"), (~F.coalesce("fed", F.lit(False))).alias("is_terminal"))

    def edges(self) -> DataFrame:
        """(target, src, dst, n_combos): edges with a combination whose far end is reached."""
        at = self.states.select("target", F.col("system_id").alias("node"), *self.dims).join(self.facts, ["node", *self.dims])
        src, dst = ("next", "node") if self.direction == "up" else ("node", "next")
        return at.groupBy("target", F.col(src).alias("src"), F.col(dst).alias("dst")).agg(F.count(F.lit(1)).alias("n_combos"))

    def origins(self) -> DataFrame:
        return self.nodes().where("is_creator or is_terminal")

    def witness(self) -> DataFrame:
        """(target, system_id, via, hop): for every traced system but the target, the smallest system one hop nearer that hands over a combination."""
        near = self.states.select("target", F.col("system_id").alias("node"), *self.dims, F.col("hop").alias("h"))
        over = near.join(self.facts, ["node", *self.dims]).select("target", F.col("next").alias("system_id"), *self.dims, "node", "h")
        both = over.join(self.states, ["target", "system_id", *self.dims]).where("hop = h + 1")
        by = both.groupBy("target", "system_id").agg(F.min(F.struct("hop", "node")).alias("m"))
        return by.select("target", "system_id", F.col("m.node").alias("via"), F.col("m.hop").alias("hop"))


def oriented(rows: DataFrame, dims: Sequence[str], direction: str, *more) -> DataFrame:
    """Rows (src, dst, dims) as (node, next, dims)."""
    near, far = {"up": ("dst", "src"), "down": ("src", "dst")}[direction]
    return rows.select(F.col(near).alias("node"), F.col(far).alias("next"), *dims, *more)


def seeds(net: Network, targets: Sequence[str] | DataFrame, direction: str = "up", include_self: bool = True) -> DataFrame:
    """(target, dims): what the edges at each target carry, its reflexive edge included or not."""
    raw = net.facts is None and net.stored is not None
    facts = oriented(net.stored, net.dims, direction) if raw else net.oriented(direction)
    at = facts.where(F.col("node").isin(list(targets))) if not isinstance(targets, DataFrame) else facts.join(targets.select(F.col("system_id").alias("node")).distinct(), "node", "left_semi")
    if not include_self:
        at = at.where("node <> next")
    at = at.select(F.col("node").alias("target"), *net.dims).distinct()
    return lowered(at, net.elements, net.dims) if raw else at


def standing_over(combos: DataFrame, elements: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(dims, one column ``over_<dim>`` a dimension): leaf combinations with all element combinations that contain them."""
    leaf = taxonomy.leaves(elements)
    for d in dims:
        combos = combos.join(leaf.where(F.col("dim") == d).select(F.col("leaf_id").alias(d), F.col("element_id").alias(f"over_{d}")).distinct(), d)
    return combos.select(*dims, *[f"over_{d}" for d in dims])


def trace(net: Network, targets: Sequence[str] | DataFrame, direction: str = "up", *, seed: DataFrame | None = None, keep: DataFrame | None = None, include_self: bool = True, max_hops: int | None = None, stop_at_origin: bool = False, scratch: Scratch | None = None) -> TraceResult:
    """``seed`` (dims): only these combinations are traced. ``keep`` (src, dst): only these flows are, with all they carry."""
    dims = list(net.dims)
    scratch = scratch or Scratch((net.stored if net.facts is None and net.stored is not None else net.combos()).sparkSession)
    if keep is not None:
        kept, raw = keep.select("src", "dst").distinct(), net.facts is None and net.stored is not None
        rows = (net.stored if raw else net.combos()).join(kept, ["src", "dst"], "left_semi")
        net = Network(net.dims, net.elements, net.systems, **{"stored" if raw else "facts": rows})
    start = seeds(net, targets, direction, include_self)
    if seed is not None:
        start = start.join(seed.select(*dims).distinct(), dims, "left_semi")
    start = scratch.save(start, "seed", release=False)
    if net.facts is None and net.stored is not None:
        over = standing_over(start.select(*dims).distinct(), net.elements, dims)
        over = scratch.save(over.join(net.stored.select(*[F.col(d).alias(f"over_{d}") for d in dims]).distinct(), [f"over_{d}" for d in dims], "left_semi"), "over", release=False)
        stored = oriented(net.stored, [], direction, *[F.col(d).alias(f"over_{d}") for d in dims])
        stored = scratch.save(stored.join(over.select(*[f"over_{d}" for d in dims]).distinct(), [f"over_{d}" for d in dims], "left_semi").distinct(), "facts", release=False)
        facts = stored.join(over, [f"over_{d}" for d in dims]).select("node", "next", *dims).distinct()
    else:
        over, facts = None, scratch.save(net.oriented(direction).join(start.select(*dims).distinct(), dims, "left_semi"), "facts", release=False)

    def step(newest: DataFrame) -> DataFrame:
        at = newest.select("target", F.col("system_id").alias("node"), *dims)
        if over is not None:
            return at.join(over, dims).join(stored, ["node", *[f"over_{d}" for d in dims]]).select("target", F.col("next").alias("system_id"), *dims)
        return at.join(facts, ["node", *dims]).select("target", F.col("next").alias("system_id"), *dims)

    def stop(newest: DataFrame) -> bool:
        at = newest.select(F.col("system_id").alias("node"), *dims)
        return not at.join(facts.where("node = next"), ["node", *dims], "left_semi").isEmpty()

    first = start.select("target", F.col("target").alias("system_id"), *dims, F.lit(0).alias("hop"))
    rounds = fixpoint(first, step, ["target", "system_id", *dims], scratch, max_hops, stop if stop_at_origin else None)
    return TraceResult(net, direction, rounds.states, facts, rounds)


def packed(net: Network, scratch: Scratch | None = None) -> tuple[Network, Codec, DataFrame]:
    """The network with each combination packed into one bigint, the codec, and the dictionary (dim, leaf_id, number)."""
    facts, leaves = net.combos(), None
    scratch = scratch or Scratch(facts.sparkSession)
    for d in net.dims:
        part = facts.select(F.lit(d).alias("dim"), F.col(d).alias("leaf_id")).distinct()
        leaves = part if leaves is None else leaves.unionByName(part)
    numbers = scratch.save(numbered(leaves), "numbers", release=False)
    codec = Codec.of(numbers, net.dims)
    return Network(("combo",), facts=scratch.save(codec.encode(facts, numbers), "packed", release=False)), codec, numbers


def trace_packed(net: Network, targets: Sequence[str] | DataFrame, direction: str = "up", **options) -> DataFrame:
    """States (target, system_id, dims, hop) of a trace that ran on packed combinations."""
    small, codec, numbers = packed(net)
    return codec.decode(trace(small, targets, direction, **options).states, numbers)


def trace_paths(net: Network, target: str, direction: str = "up", max_paths: int | None = None, scratch: Scratch | None = None) -> DataFrame:
    """The literal form: (target, path, n_combos, status) for every path looked at, `kept`, `empty` or `loop`.

    A path may repeat its end at once (a creation edge), but not come back to a system after another. All open paths of a
    length go forward together, as rows, however many there are; only a caller who sets ``max_paths`` gets an error for more. What is carried is
    looked up among the facts of the target's combinations, as no other can enter later.
    """
    dims = list(net.dims)
    scratch = scratch or Scratch(net.combos().sparkSession)
    every = net.oriented(direction)
    pairs = scratch.save(every.select("node", "next").distinct(), "pairs", release=False)
    opened = scratch.save(every.where(F.col("node") == target).select(F.array(F.lit(target)).alias("path"), *dims).distinct(), "p0", release=False)
    facts = scratch.save(every.join(opened.select(*dims).distinct(), dims, "left_semi"), "facts", release=False)
    out, k = opened.select("path").distinct().withColumn("status", F.lit("kept")).withColumn("n_combos", F.lit(opened.count())), 0
    while not opened.isEmpty():
        k += 1
        heads = opened.select("path", F.element_at("path", -1).alias("node")).distinct()
        tried = heads.join(pairs, "node").select("path", "node", "next")
        times = F.size(F.filter("path", lambda x: x == F.col("next")))
        loops = (times > 0) & ((F.col("node") != F.col("next")) | (times > 1))
        tried = scratch.save(tried.withColumn("loop", loops), f"t{k}", release=False)
        if max_paths is not None and (n := tried.where("not loop").count()) > max_paths:
            raise ValueError(f"{n} open paths; the limit is {max_paths}")
        carried = opened.withColumn("node", F.element_at("path", -1)).join(tried.where("not loop"), ["path", "node"]).join(facts, ["node", "next", *dims], "left_semi")
        opened = scratch.save(carried.select(F.concat("path", F.array("next")).alias("path"), *dims), f"p{k}", release=False)
        kept = opened.groupBy("path").agg(F.count(F.lit(1)).alias("n_combos"))
        seen = tried.select(F.concat("path", F.array("next")).alias("path"), "loop").join(kept, "path", "left")
        status = F.when(F.col("loop"), "loop").when(F.col("n_combos").isNull(), "empty").otherwise("kept")
        out = out.unionByName(seen.select("path", status.alias("status"), F.coalesce("n_combos", F.lit(0)).alias("n_combos")))
    return out.select(F.lit(target).alias("target"), F.array_join("path", ">").alias("path"), F.col("n_combos").cast("long").alias("n_combos"), "status")


def path_edges(paths: DataFrame, direction: str = "up") -> DataFrame:
    """(src, dst) on surviving loop-free paths."""
    steps = paths.where("status = 'kept'").select(F.split("path", ">").alias("p")).where("size(p) > 1")
    pair = F.explode(F.transform(F.sequence(F.lit(0), F.size("p") - 2), lambda i: F.struct(F.get("p", i).alias("near"), F.get("p", i + 1).alias("far"))))
    e = steps.select(pair.alias("e")).select("e.near", "e.far").distinct()
    src, dst = ("far", "near") if direction == "up" else ("near", "far")
    return e.select(F.col(src).alias("src"), F.col(dst).alias("dst"))


def trace_laminar(net: Network, elements: DataFrame, targets: Sequence[str], direction: str = "up", scratch: Scratch | None = None) -> DataFrame:
    """(target, system_id, dims): states over elements as stored, without leaf expansion; ``net.facts`` holds elements.

    In a tree two elements are nested or disjoint, so two combinations meet, dimension by dimension, in the deeper element if one
    stands over the other. Per dimension the join is on ancestor pairs from the closure.
    """
    from flowtrace.operators import taxonomy

    dims = list(net.dims)
    scratch = scratch or Scratch(net.facts.sparkSession)
    up = taxonomy.closure(elements)
    meets = up.select("dim", F.col("element_id").alias("x"), F.col("ancestor_id").alias("y"), F.col("element_id").alias("m"))
    meets = meets.union(meets.select("dim", F.col("y").alias("x"), F.col("x").alias("y"), "m")).distinct()
    meets = scratch.save(meets, "meets", release=False)
    facts = scratch.save(net.oriented(direction), "facts", release=False)

    def step(newest: DataFrame) -> DataFrame:
        at = newest.select("target", F.col("system_id").alias("node"), *[F.col(d).alias(f"x_{d}") for d in dims])
        for d in dims:
            at = at.join(meets.where(F.col("dim") == d).select(F.col("x").alias(f"x_{d}"), F.col("y").alias(d), F.col("m").alias(f"m_{d}")), f"x_{d}").drop(f"x_{d}")
        return at.join(facts, ["node", *dims]).select("target", F.col("next").alias("system_id"), *[F.col(f"m_{d}").alias(d) for d in dims])

    first = seeds(net, targets, direction).select("target", F.col("target").alias("system_id"), *dims, F.lit(0).alias("hop"))
    return fixpoint(first, step, ["target", "system_id", *dims], scratch).states.select("target", "system_id", *dims)


def retirement_impact(net: Network, system: str, scratch: Scratch | None = None) -> DataFrame:
    """(system_id, n_lost_combos, n_still_fed_combos, fully_lost) of systems downstream of ``system``.

    A combination is lost at a system if, with ``system`` and its edges gone, no creator of it (or system that sends it without being
    fed) reaches that system any more.
    """
    dims = list(net.dims)
    spark = net.combos().sparkSession
    facts = (scratch or Scratch(spark)).save(net.combos(), "all", release=False)
    base = Network(net.dims, facts=facts)
    hit = trace(base, [system], "down").states.where(F.col("system_id") != system).select("system_id", *dims).distinct()
    mine = facts.join(hit.select(*dims).distinct(), dims, "left_semi").where((F.col("src") != system) & (F.col("dst") != system))
    fed = facts.where("src <> dst").select(F.col("dst").alias("system_id"), *dims).distinct()
    makers = mine.where("src = dst").select(F.col("src").alias("system_id"), *dims)
    sources = mine.select(F.col("src").alias("system_id"), *dims).distinct().join(fed, ["system_id", *dims], "left_anti").union(makers).distinct()
    own = Scratch(spark)
    rest = own.save(mine, "facts", release=False)

    def step(newest: DataFrame) -> DataFrame:
        return newest.select(F.col("system_id").alias("src"), *dims).join(rest, ["src", *dims]).select(F.col("dst").alias("system_id"), *dims)

    alive = fixpoint(sources.withColumn("hop", F.lit(0)), step, ["system_id", *dims], own).states.select("system_id", *dims, F.lit(1).alias("fed"))
    by = hit.join(alive, ["system_id", *dims], "left").groupBy("system_id").agg(F.sum(F.when(F.col("fed").isNull(), 1).otherwise(0)).alias("n_lost_combos"), F.sum(F.coalesce("fed", F.lit(0))).alias("n_still_fed_combos"))
    return by.select("system_id", F.col("n_lost_combos").cast("long").alias("n_lost_combos"), F.col("n_still_fed_combos").cast("long").alias("n_still_fed_combos"), (F.col("n_still_fed_combos") == 0).alias("fully_lost"))


def fault_sources(net: Network, systems: Sequence[str]) -> DataFrame:
    """(system_id, n_explained, max_hop): upstream candidates by how many of the faulty systems each could explain."""
    nodes = trace(net, systems).states.where("system_id <> target").groupBy("target", "system_id").agg(F.min("hop").alias("hop"))
    return nodes.groupBy("system_id").agg(F.count(F.lit(1)).alias("n_explained"), F.max("hop").alias("max_hop"))


def critical(net: Network, k: int = 10, measure: str = "degree") -> DataFrame:
    """(system_id, measure, value, rnk): top k by `degree`, `combos`, `reach` (systems downstream, exact) or `reach_hll` (sketches)."""
    facts, dims = net.combos(), list(net.dims)
    if measure == "degree":
        ends = net.edges().where("src <> dst")
        by = ends.select(F.col("src").alias("system_id"), F.col("dst").alias("o")).union(ends.select("dst", "src")).groupBy("system_id").agg(F.countDistinct("o").alias("value"))
    elif measure == "combos":
        by = facts.select(F.explode(F.array("src", "dst")).alias("system_id"), *dims).distinct().groupBy("system_id").agg(F.count(F.lit(1)).alias("value"))
    elif measure == "reach":
        every = facts.select(F.col("src").alias("system_id")).distinct()
        by = trace(net, every, "down").states.where("system_id <> target").groupBy(F.col("target").alias("system_id")).agg(F.countDistinct("system_id").alias("value"))
    elif measure == "reach_hll":
        by = sketched_reach(net)
    else:
        raise ValueError(measure)
    top = by.orderBy(F.desc("value"), "system_id").limit(k)
    from pyspark.sql import Window

    return top.select("system_id", F.lit(measure).alias("measure"), F.col("value").cast("long").alias("value"), F.rank().over(Window.orderBy(F.desc("value"))).alias("rnk"))


def sketched_reach(net: Network, lg_k: int = 12) -> DataFrame:
    """(system_id, value): distinct systems downstream, by sketches of fixed size handed against the flow until no estimate moves.

    State: one sketch per (system, combination) of what lies below it; a round merges those of the next systems in.
    """
    dims, spark = list(net.dims), net.combos().sparkSession
    scratch = Scratch(spark)
    facts = scratch.save(net.combos(), "facts", release=False)
    state = facts.select(F.explode(F.array("src", "dst")).alias("node"), *dims).distinct().groupBy("node", *dims).agg(F.hll_sketch_agg("node", lg_k).alias("sk"))
    state, last, k = scratch.save(state, "s0", release=False), None, 0
    while True:
        total = state.agg(F.sum(F.hll_sketch_estimate("sk"))).first()[0]
        if total == last:
            break
        last, k = total, k + 1
        below = facts.where("src <> dst").join(state.withColumnRenamed("node", "dst"), ["dst", *dims]).select(F.col("src").alias("node"), *dims, "sk")
        state = scratch.save(state.unionByName(below).groupBy("node", *dims).agg(F.hll_union_agg("sk").alias("sk")), f"s{k}", release=False)
        scratch.drop(f"s{k - 1}")
    by = state.groupBy(F.col("node").alias("system_id")).agg(F.hll_sketch_estimate(F.hll_union_agg("sk")).alias("n"))
    sends = facts.select(F.col("src").alias("system_id")).distinct()
    return by.join(sends, "system_id", "left_semi").select("system_id", (F.col("n") - 1).alias("value"))
