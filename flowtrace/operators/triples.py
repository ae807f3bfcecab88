"""Triples (s, p, o): template ingestion, conjunctive patterns, recursive paths, inference, and the way to network tables and back."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowtrace.operators.network import Network
from flowtrace.plans.fixpoint import fixpoint
from flowtrace.plans.scratch import Scratch


class T:
    """Transforms of a column before it becomes a term; a null term makes no triple."""

    @staticmethod
    def trim(c: Column) -> Column:
        return F.trim(c)

    @staticmethod
    def lower(c: Column) -> Column:
        return F.lower(F.trim(c))

    @staticmethod
    def mapped(values: dict[str, str]) -> Callable[[Column], Column]:
        """Case-insensitive; words outside the map stay as they are."""
        def to(c: Column) -> Column:
            table = F.create_map(*[F.lit(x) for k, v in values.items() for x in (k.lower(), v)])
            return F.coalesce(F.element_at(table, F.lower(F.trim(c))), F.trim(c))
        return to

    @staticmethod
    def split(by: str) -> Callable[[Column], Column]:
        """Several terms; blanks are skipped."""
        return lambda c: F.filter(F.transform(F.split(c, by), lambda x: F.trim(x)), lambda x: x != "")

    @staticmethod
    def prefixed(prefix: str) -> Callable[[Column], Column]:
        return lambda c: F.concat(F.lit(prefix), c)

    @staticmethod
    def matched(pattern: str, group: int = 1) -> Callable[[Column], Column]:
        return lambda c: F.nullif(F.regexp_extract(c, pattern, group), F.lit(""))

    @staticmethod
    def date(fmt: str = "yyyy-MM-dd") -> Callable[[Column], Column]:
        return lambda c: F.date_format(F.try_to_timestamp(c.cast("string")), fmt)


@dataclass(frozen=True)
class Template:
    """``subject``: a format with {column}; ``facts``: (predicate, column, transforms, prefix of the object)."""

    subject: str
    facts: Sequence[tuple[str, str, Sequence[Callable[[Column], Column]], str]]

    def subject_column(self) -> Column:
        import re

        parts = [F.col(x[1:-1]).cast("string") if x.startswith("{") else F.lit(x) for x in re.split(r"(\{\w+\})", self.subject) if x]
        return F.concat(*parts)


def _triples(objects: Column, subject: Column, predicate: str, prefix: str) -> Column:
    return F.transform(objects, lambda o: F.struct(subject.alias("s"), F.lit(predicate).alias("p"), F.concat(F.lit(prefix), o).alias("o")))


def ingest(rows: DataFrame, templates: Sequence[Template]) -> DataFrame:
    """All templates in one pass over ``rows``: each row makes an array of triples, which is unfolded."""
    made = []
    for t in templates:
        for predicate, column, transforms, prefix in t.facts:
            value = F.col(column).cast("string")
            for f in transforms:
                value = f(value)
            many = value if any(getattr(f, "__qualname__", "").startswith("T.split") for f in transforms) else F.array(value)
            made.append(_triples(many, t.subject_column(), predicate, prefix))
    out = rows.select(F.explode(F.flatten(F.array(*[F.coalesce(m, F.array().cast("array<struct<s:string,p:string,o:string>>")) for m in made]))).alias("t")).select("t.*")
    return out.where("s is not null and o is not null and trim(o) <> ''").distinct()


@dataclass(frozen=True)
class Pattern:
    """Terms that start with ? are variables."""

    s: str
    p: str
    o: str

    def variables(self) -> list[str]:
        return list(dict.fromkeys(t[1:] for t in (self.s, self.p, self.o) if t.startswith("?")))

    def rows(self, tr: DataFrame) -> DataFrame:
        out, seen = tr, {}
        for place, term in zip("spo", (self.s, self.p, self.o), strict=True):
            if not term.startswith("?"):
                out = out.where(F.col(place) == term)
            elif term in seen:
                out = out.where(F.col(place) == F.col(seen[term]))
            else:
                seen[term] = place
        return out.select(*[F.col(place).alias(term[1:]) for term, place in seen.items()])


@dataclass
class Match:
    """A conjunctive query; ``order`` is `selective` (see plans.planner) or `given`."""

    patterns: Sequence[Pattern]
    select: Sequence[str]
    optional: Sequence[Sequence[Pattern]] = field(default_factory=list)
    where: Column | None = None
    distinct: bool = True
    order: str = "selective"


def join_all(tr: DataFrame, patterns: Sequence[Pattern]) -> DataFrame:
    out, bound = None, set()
    for p in patterns:
        rows, own = p.rows(tr), set(p.variables())
        if out is None:
            out = rows
        elif own & bound:
            out = out.join(rows, sorted(own & bound))
        else:
            out = out.crossJoin(rows)  # patterns without a common variable: a product is what was asked for
        bound |= own
    return out


def match(tr: DataFrame, q: Match) -> DataFrame:
    from flowtrace.plans import planner

    patterns = planner.order_patterns(tr, q.patterns) if q.order == "selective" else list(q.patterns)
    out = join_all(tr, patterns)
    for group in q.optional:
        extra = join_all(tr, group)
        out = out.join(extra, sorted(set(out.columns) & set(extra.columns)), "left")
    if q.where is not None:
        out = out.where(q.where)
    out = out.select(*q.select)
    return out.distinct() if q.distinct else out


def union(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.distinct()


def path(tr: DataFrame, predicate: str, start: str | None = None, scratch: Scratch | None = None) -> DataFrame:
    """(s, o): one hop or more along a predicate, from ``start`` or from everywhere."""
    hops = tr.where(F.col("p") == predicate).select(F.col("s").alias("m"), F.col("o").alias("n"))
    first = hops.select(F.col("m").alias("s"), F.col("n").alias("o")).distinct()
    if start is not None:
        first = first.where(F.col("s") == start)

    def step(newest: DataFrame) -> DataFrame:
        return newest.select("s", F.col("o").alias("m")).join(hops, "m").select("s", F.col("n").alias("o"))

    return fixpoint(first.withColumn("hop", F.lit(1)), step, ["s", "o"], scratch or Scratch(tr.sparkSession)).states.select("s", "o")


def from_network(net: Network) -> DataFrame:
    """Edge facts as triples: a node for each (src, dst, combination) with its ends and elements, plus the taxonomy."""
    facts = net.combos()
    node = F.to_json(F.array("src", "dst", *net.dims))  # keeps nulls and any character apart
    parts = [F.struct(node.alias("s"), F.lit(p).alias("p"), F.col(c).alias("o")) for p, c in (("from", "src"), ("to", "dst"), *((f"has_{d}", d) for d in net.dims))]
    out = facts.select(F.explode(F.array(*parts)).alias("t")).select("t.*").where("o is not null")
    if net.elements is not None:
        tree = net.elements.where("parent_id is not null").select(F.col("element_id").alias("s"), F.lit("part_of").alias("p"), F.col("parent_id").alias("o"))
        out = out.unionByName(tree)
    return out.distinct()


def to_network(tr: DataFrame, dims: Sequence[str]) -> Network:
    """The network of edge nodes; a node without an element of a dimension has null there, one with several stands for each combination."""
    names = {"from": "src", "to": "dst", **{f"has_{d}": d for d in dims}}
    flat = tr.where(F.col("p").isin(list(names))).groupBy("s").agg(*[F.collect_set(F.when(F.col("p") == p, F.col("o"))).alias(c) for p, c in names.items()])
    for c in names.values():
        flat = flat.withColumn(c, F.explode_outer(c))
    return Network(tuple(dims), facts=flat.where("src is not null or dst is not null").select("src", "dst", *dims).distinct())


def infer(tr: DataFrame, rules: Sequence[str] = ("subtype", "part_of", "creates")) -> DataFrame:
    """Triples with what follows: types of supertypes, part-of closure, and `creates` for whatever an edge from a system to itself has."""
    out = tr
    if "subtype" in rules and not tr.where("p = 'subtype_of'").isEmpty():
        up = path(tr, "subtype_of")
        out = out.unionByName(tr.where("p = 'type'").select("s", F.col("o").alias("t")).join(up.select(F.col("s").alias("t"), "o"), "t").select("s", F.lit("type").alias("p"), "o"))
    if "part_of" in rules:
        out = out.unionByName(path(tr, "part_of").select("s", F.lit("part_of").alias("p"), "o"))
    if "creates" in rules:
        ends = tr.where("p = 'from'").select("s", F.col("o").alias("f")).join(tr.where("p = 'to'").select("s", F.col("o").alias("g")), "s").where("f = g")
        out = out.unionByName(ends.select(F.col("f").alias("s"), F.lit("creates").alias("p"), F.col("s").alias("o")))
    return out.distinct()
