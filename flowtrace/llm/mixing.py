"""Mixing sources to target weights by temperature [native].

Token shares p of the sources are raised to an exponent a and normalised: w = p^a / sum p^a. a = 1 keeps the natural mix, a = 0
is uniform. The exponent is bisected to the one whose weights have a target entropy, or to the smallest of 0 to 1 under which no
source is repeated more often than a limit. The weights are realised under a token budget as
block permutations: a source's stream is one permutation of its documents after another (epochs), cut at the source's share
of the budget, and the stream is laid over equal blocks so that each block has the target mix; within a block order is random.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowtrace.llm.common import cells, local_table, ranked, running

#: Sources are a dimension, not data: more of them than this is an error, not a sample.
MOST_SOURCES = 200_000


@dataclass(frozen=True)
class Mix:
    exponent: float
    budget: int
    quota: dict  # source -> tokens


def weights(tokens: dict, exponent: float) -> dict:
    most = max(tokens.values())
    raw = {s: (t / most) ** exponent for s, t in tokens.items()}  # the largest is 1, so the sum is never 0
    whole = sum(raw.values())
    return {s: x / whole for s, x in raw.items()}


def entropy(shares: dict) -> float:
    return -sum(x * math.log(x) for x in shares.values() if x > 0)


def repeats(tokens: dict, exponent: float, budget: int | None) -> dict:
    """Epochs of each source; without a budget the least repeated source is used exactly once."""
    w = weights(tokens, exponent)
    if budget is None:
        budget = 1 / min(w[s] / t for s, t in tokens.items())
    return {s: budget * w[s] / t for s, t in tokens.items()}


def solve(tokens: dict, max_repeat: float | None = None, target_entropy: float | None = None, budget: int | None = None, steps: int = 60) -> Mix:
    """Exponent, budget and quotas for sources with these (positive) token counts.

    A repetition limit cuts a budget that would break it under any weights to limit times tokens. With a target entropy the exponent
    is the one that meets it, above 1 if the natural mix has more; an entropy that no exponent gives, one whose weights break a repetition
    limit given as well, and a limit under 1 without a budget are errors.
    """
    tokens = {s: t for s, t in tokens.items() if t > 0}
    if not tokens:
        return Mix(1.0, 0, {})
    if max_repeat is not None and budget is not None:
        budget = min(budget, math.floor(max_repeat * sum(tokens.values())))

    def limited(a: float) -> bool:
        return max_repeat is None or max(repeats(tokens, a, budget).values()) <= max_repeat * (1 + 1e-9)

    def fits(a: float) -> bool:
        return limited(a) if target_entropy is None else entropy(weights(tokens, a)) <= target_entropy + 1e-12

    low, high = 0.0, 1.0  # fits(high) is sought to stay true
    if target_entropy is not None:
        if target_entropy > math.log(len(tokens)) + 1e-9:
            raise ValueError(f"the entropy of {len(tokens)} sources is at most {math.log(len(tokens))}")
        while not fits(high):
            if high > 1e6:
                raise ValueError(f"no exponent gives the entropy {target_entropy}")
            low, high = high, 2 * high
    elif not fits(high):
        raise ValueError(f"the natural mix repeats its sources more than {max_repeat} times")
    if fits(low):
        high = low
    else:
        for _ in range(steps):
            mid = (low + high) / 2
            low, high = (low, mid) if fits(mid) else (mid, high)
    if not limited(high):
        raise ValueError(f"weights of entropy {target_entropy} repeat a source more than {max_repeat} times")
    often = repeats(tokens, high, budget)
    quota = {s: round(often[s] * t) for s, t in tokens.items()}
    return Mix(high, sum(quota.values()), quota)


def token_count(text: Column) -> Column:
    return F.when(text.isNull(), F.lit(0)).otherwise(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+"))).cast("long")


def schedule(docs: DataFrame, max_repeat: float | None = 2.0, target_entropy: float | None = None, budget: int | None = None, seed: int = 29, blocks: int | None = None) -> tuple[DataFrame, Mix]:
    """(row_key, doc_id, source, n_tokens, n_rows, epoch, block, slot) and the mix.

    One row for each distinct (doc_id, text, source) and epoch in which it is used; ``n_rows`` is how often that row stands in the table.
    Null sources are one source of their own. A source without tokens has no share to raise: its rows are kept once, in
    the last block. Ties and order within a block follow a hash. Empty tables give no rows.
    """
    spark = docs.sparkSession
    units = docs.select(F.xxhash64("doc_id", "text", "source").alias("row_key"), F.col("doc_id").cast("long").alias("doc_id"), "source", token_count(F.col("text")).alias("n_tokens"))
    units = units.groupBy("row_key", "doc_id", "source").agg(F.max("n_tokens").alias("n_tokens"), F.count(F.lit(1)).alias("n_rows")).withColumn("mass", F.col("n_tokens") * F.col("n_rows"))
    sums = units.groupBy("source").agg(F.sum("mass").alias("t"), F.count(F.lit(1)).alias("n")).limit(MOST_SOURCES + 1).collect()
    if len(sums) > MOST_SOURCES:
        raise ValueError(f"more than {MOST_SOURCES} sources")
    tokens = {r["source"]: r["t"] for r in sums}
    mix = solve(tokens, max_repeat, target_entropy, budget)
    blocks = blocks or max(8, math.ceil(mix.budget / 50_000_000))
    plan = [{"s": s, "t": t, "q": mix.quota.get(s, 0)} for s, t in tokens.items()]
    plan = local_table(spark, plan, "s:string,t:bigint,q:bigint")
    held = units.join(plan, F.col("source").eqNullSafe(F.col("s")), "inner").drop("s")
    epochs = F.when(F.col("q") > 0, F.ceil(F.col("q") / F.col("t"))).otherwise(F.when(F.col("t") > 0, 0).otherwise(1))
    used = held.where(epochs > 0).withColumn("epoch", F.explode(F.sequence(F.lit(0), epochs.cast("int") - 1)))
    key = F.xxhash64(F.lit(seed), "epoch", "row_key")
    laid = running(used, ["source", "epoch"], [key, F.col("row_key"), F.col("doc_id")], F.col("mass"), "before", key, cells(max((r["n"] for r in sums), default=0)))
    at = F.col("epoch").cast("long") * F.col("t") + F.col("before")
    whole = (F.col("mass") == 0) & ((F.col("epoch").cast("long") + 1) * F.col("t") <= F.col("q"))  # without tokens, in an epoch that is used to its end
    laid = laid.where((F.col("t") == 0) | (at < F.col("q")) | whole)
    laid = laid.withColumn("block", F.when(F.col("t") == 0, blocks - 1).otherwise(F.least(F.floor(at * F.lit(blocks) / F.col("q")), F.lit(blocks - 1))).cast("int"))
    fresh = F.xxhash64(F.lit(seed + 1), "epoch", "row_key")
    out = ranked(laid, ["block"], [fresh, F.col("row_key"), F.col("doc_id")], "slot", fresh, cells(math.ceil(mix.budget / blocks)))
    return out.select("row_key", "doc_id", "source", "n_tokens", "n_rows", "epoch", "block", "slot"), mix


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The documents as often as the schedule uses them, in the columns of ``docs``."""
    plan, _ = schedule(docs, **options)
    uses = plan.groupBy("row_key").agg(F.count(F.lit(1)).cast("int").alias("__uses")).withColumnRenamed("row_key", "__key")
    keyed = docs.withColumn("__key", F.xxhash64("doc_id", "text", "source"))
    return keyed.join(uses, "__key").withColumn("__i", F.explode(F.sequence(F.lit(1), F.col("__uses")))).select(*[keyed[c] for c in docs.columns])
