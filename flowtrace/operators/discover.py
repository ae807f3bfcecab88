"""Discovery: connections mined from logs, copies and text, held against the declared ones."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def reconcile(declared: DataFrame, observed: DataFrame) -> DataFrame:
    """(src, dst, status, n_evidence): one full join; `confirmed`, `new` or `stale`."""
    seen = observed.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_evidence"))
    both = declared.select("src", "dst").distinct().withColumn("d", F.lit(True)).join(seen, ["src", "dst"], "full_outer")
    status = F.when(F.col("d").isNull(), "new").when(F.col("n_evidence").isNull(), "stale").otherwise("confirmed")
    return both.select("src", "dst", status.alias("status"), F.coalesce("n_evidence", F.lit(0)).cast("long").alias("n_evidence"))


def detection_delay(declared: DataFrame, observed: DataFrame, at: str, since: str) -> DataFrame:
    """(n_new, least_days, most_days, sum_days): days from the declaration's date to the first evidence of connections that it lacks."""
    first = observed.groupBy("src", "dst").agg(F.min(at).alias("first")).join(declared.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
    days = F.datediff("first", F.to_date(F.lit(since)))
    return first.agg(F.count(F.lit(1)).alias("n_new"), F.min(days).cast("long").alias("least_days"), F.max(days).cast("long").alias("most_days"), F.sum(days).cast("long").alias("sum_days"))


def from_sequence(rows: DataFrame, key: Sequence[str], order: Sequence[str], node: str) -> DataFrame:
    """(key, src, dst): a node and the one after it under the same key."""
    by = Window.partitionBy(*key).orderBy(*order)
    return rows.select(*key, F.col(node).cast("string").alias("src"), F.lead(F.col(node).cast("string")).over(by).alias("dst")).where("dst is not null")


def from_copies(docs: DataFrame) -> DataFrame:
    """(src, dst, doc_id): a text's source and the source of its next copy; texts meet by their hash and length."""
    by = Window.partitionBy("h", "n").orderBy("doc_id")
    keyed = docs.where("text is not null").select("doc_id", "source", F.sha2(F.col("text").cast("binary"), 256).alias("h"), F.length("text").alias("n"))
    return keyed.select(F.col("source").alias("src"), F.lead("source").over(by).alias("dst"), F.lead("doc_id").over(by).alias("doc_id")).where("dst is not null and src <> dst")


def _cut(width: int) -> Callable[[Column], Column]:
    return lambda i: F.substring(F.col("text"), i, F.lit(width))


def from_containment(docs: DataFrame, items: DataFrame, k: int = 8) -> DataFrame:
    """(doc_id, item_id): items whose whole text stands in a document.

    An item of k + 2 words or more meets the documents that hold its second to (k + 1)th word in a row, since the document may go on
    from its first and last word without a space. A shorter one of three words or more meets those that hold its second word, and any
    other those that hold its first three characters, or all of it if it has fewer. All are equi-joins; the containment test runs on
    candidates only. Items of the same text are looked for once.
    """
    split = lambda c: F.split(F.trim(F.regexp_replace(c, "\\s+", " ")), " ")
    named = items.where("text is not null and text <> ''").select("item_id", F.col("text").alias("item"))
    words, n = F.col("w"), F.size("w")
    key = F.when(n >= k + 2, F.concat(F.lit("g"), F.array_join(F.slice(words, 2, k), " "))).when(n >= 3, F.concat(F.lit("w"), F.get(words, F.lit(1)))).otherwise(F.concat(F.least(F.length("item"), F.lit(3)).cast("string"), F.substring("item", 1, 3)))
    keyed = named.select("item").distinct().withColumn("w", split(F.col("item"))).select("item", key.alias("key"))
    d = docs.where("text is not null").select("doc_id", "text")
    asked = keyed.select("key").distinct()
    shapes = {r[0] for r in asked.select(F.substring("key", 1, 1)).distinct().collect()}  # of five possible ones
    parts = []
    for shape in sorted(shapes):
        if shape == "g":
            grams = F.when(n >= k, F.transform(F.sequence(F.lit(1), F.greatest(n - k + 1, F.lit(1))), lambda i: F.array_join(F.slice(words, i, k), " "))).otherwise(F.array())
        elif shape == "w":
            grams = words
        else:
            width = int(shape)
            grams = F.when(F.length("text") >= width, F.transform(F.sequence(F.lit(1), F.greatest(F.length("text") - width + 1, F.lit(1))), _cut(width))).otherwise(F.array())
        held = d.withColumn("w", split(F.col("text"))).select("doc_id", F.explode(F.array_distinct(grams)).alias("g"))
        parts.append(held.select("doc_id", F.concat(F.lit(shape), "g").alias("key")).join(asked, "key", "left_semi"))
    if not parts:
        return d.join(named, F.lit(False)).select("doc_id", "item_id")
    seen = parts[0]
    for p in parts[1:]:
        seen = seen.unionByName(p)
    found = seen.join(keyed, "key").select("doc_id", "item").distinct().join(d, "doc_id").where(F.contains("text", "item")).select("doc_id", "item").distinct()
    return found.join(named, "item").select("doc_id", "item_id").distinct()


def from_text(rows: DataFrame, source: str, text: str, pattern: str, group: int = 1) -> DataFrame:
    """(src, dst): every match of a pattern in a text is a connection."""
    return rows.select(F.col(source).alias("src"), F.explode(F.regexp_extract_all(F.col(text), F.lit(pattern), F.lit(group))).alias("dst"))
