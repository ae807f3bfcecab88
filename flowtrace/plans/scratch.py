"""Written tables in the shared folder, and small driver-made tables."""

from __future__ import annotations

import gc
import json
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


class Scratch:
    """Written tables below ``spark.checkpoint.dir``: they cut lineage and outlive lost executors."""

    def __init__(self, spark: SparkSession, codec: str = "zstd"):
        root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
        if not root:  # one machine only: elsewhere executors would write where the driver cannot read
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            root = tempfile.gettempdir() + "/flowtrace-scratch"
        self.spark, self.root, self.codec = spark, f"{root.rstrip('/')}/flowtrace-{uuid.uuid4().hex}", codec

    def save(self, df: DataFrame, name: str, release: bool = True) -> DataFrame:
        path, schema = f"{self.root}/{name}", df.schema
        df.write.option("compression", self.codec).mode("overwrite").parquet(path)
        del df
        if release:
            self.release()
        return self.spark.read.schema(schema).parquet(path)

    def counted(self, df: DataFrame, name: str, release: bool = True) -> tuple[DataFrame, int]:
        """The written table and its number of rows, taken by the job that writes it."""
        seen = Observation()
        out = self.save(df.observe(seen, F.count(F.lit(1)).alias("n")), name, release)
        return out, seen.get["n"]

    def drop(self, *names: str) -> None:
        """Deletes tables that no later step reads."""
        jvm, conf = self.spark._jvm, self.spark._jsc.hadoopConfiguration()
        for name in names:
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
            path.getFileSystem(conf).delete(path, True)

    def release(self) -> None:
        """Lets Spark remove shuffle files of plans that are no longer referenced."""
        gc.collect()
        self.spark._jvm.System.gc()


def local_table(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A small driver-made table as one JSON literal: it stays a plain projection, without Python on the executors."""
    return spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(rows)), f"array<struct<{schema}>>")).alias("x")).select("x.*")
