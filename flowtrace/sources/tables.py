"""Reading the given tables and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """An extract with a declared schema, never an inferred one."""
    return spark.read.schema(schema).option("header", True).csv(path)


def groups_json(spark: SparkSession, path: str) -> DataFrame:
    shape = "group_id string, concepts array<struct<element_id:string,treatment:string>>, sets array<map<string,array<string>>>"
    return spark.read.schema(shape).json(path)


def register(net, spark: SparkSession, prefix: str = "") -> None:
    """Views for ad-hoc SQL: systems, flow_combos, elements and their closure."""
    from flowtrace.operators import taxonomy

    net.combos().createOrReplaceTempView(f"{prefix}flow_combos")
    net.nodes().createOrReplaceTempView(f"{prefix}systems")
    if net.elements is not None:
        net.elements.createOrReplaceTempView(f"{prefix}elements")
        taxonomy.closure(net.elements).createOrReplaceTempView(f"{prefix}closure")
