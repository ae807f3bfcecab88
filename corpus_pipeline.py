"""A training-data pipeline over `documents`: low quality out, one of each near-duplicate group, repeated passages out, sources mixed, sequences packed."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from flowtrace.llm import mixing, packing, parity, prefix_trees, quality
from flowtrace.llm.common import Scratch, table


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored 0.3 or more by rules learnt from `labels`."""
    return quality.kept(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that with the smallest id, of each group linked at a Jaccard similarity of 0.8 of five-word shingles."""
    return parity.one_of_each(docs)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the words under 35-word windows that start anywhere else."""
    return prefix_trees.deduplicated(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources at a temperature that repeats none more than twice; the largest is used once, so every document stays."""
    return mixing.mixed(docs, max_repeat=2.0)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens with their places in sequences."""
    return packing.pack(docs, packing.vocabulary())


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_classifier", quality_classifier), ("jaccard_join", jaccard_join), ("substring_dedup", substring_dedup), ("source_mixing", source_mixing), ("best_fit_packing", best_fit_packing),
]

#: Shingle links, rule learning and byte-pair tokens have no SQL form; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last stage; each stage is written to the shared folder and read again."""
    scratch, docs = Scratch(spark), table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES[:-1]):
        docs = scratch.save(stage(spark, docs, sf_dir), f"{k}-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
