"""The registered queries of the training-data operators: each runs its operator, with production parameters, over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowtrace.llm import ann, chat, induced, mixing, packing, parity, prefix_trees, quality, sharding, sql, topk
from flowtrace.llm.common import table


def op1_parity_sketch_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return parity.join(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op2_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    probe = "\\### Assistant: </turn> ok"
    rows = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    extra = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(probe).alias("text"))
    return chat.digests(chat.examples(rows.unionByName(extra)))


def op3_hypergeometric_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"), 24)


def op4_temperature_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan, _ = mixing.schedule(table(spark, sf_dir, "documents"), max_repeat=2.0)
    return plan.drop("row_key")


def op5_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.search(table(spark, sf_dir, "embeddings"), 50, 5).drop("read")


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), packing.vocabulary())


def op7_prefix_suffix_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_trees.dedup_digests(table(spark, sf_dir, "documents"))


def op8_rule_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rows = quality.scored(docs.select("doc_id", "text"), quality.train(docs, table(spark, sf_dir, "labels")))
    return rows.select("doc_id", quality.held_out().alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op9_induced_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    return induced.dedup_digests(table(spark, sf_dir, "documents"))


def op10_inverted_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(table(spark, sf_dir, "embeddings"), 100, 10)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_parity_sketch_join, op2_chat_formatting, op3_hypergeometric_shards, op4_temperature_mixing, op5_exact_top_k, op6_best_fit_packing, op7_prefix_suffix_trees, op8_rule_classifier, op9_induced_suffix_array, op10_inverted_file]
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {"op1_parity_sketch_join": sql.JACCARD, "op2_chat_formatting": sql.CHAT, "op5_exact_top_k": sql.TOP_K, "op7_prefix_suffix_trees": sql.WORD_REPEATS, "op9_induced_suffix_array": sql.BYTE_REPEATS}
