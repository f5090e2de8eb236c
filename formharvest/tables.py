"""The given tables as DataFrames and temporary views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = NAMES) -> None:
    """Makes the tables visible to ``spark.sql``."""
    for name in names:
        table(spark, sf_dir, name).createOrReplaceTempView(name)
