"""File sources and sinks around a crawl: saved pages, plans, records, reports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

PLAN = "query_idx long, cycle int, coords string"


def read_saved_pages(spark: SparkSession, path: str) -> DataFrame:
    """HTML files (one page each) as (url, html); the file's path stands for the URL."""
    return spark.read.text(path, wholetext=True).select(F.input_file_name().alias("url"), F.col("value").alias("html"))


def write_plan_csv(plan: DataFrame, path: str) -> None:
    """A plan as CSV with coordinates joined by blanks."""
    plan.select("query_idx", "cycle", F.concat_ws(" ", F.col("coords").cast("array<string>")).alias("coords")).write.mode("overwrite").option("header", True).csv(path)


def read_plan_csv(spark: SparkSession, path: str) -> DataFrame:
    rows = spark.read.schema(PLAN).option("header", True).csv(path)
    return rows.select("query_idx", "cycle", F.split("coords", " ").cast("array<int>").alias("coords"))


def write_records(records: DataFrame, path: str, layout: str = "parquet") -> None:
    """Records by form, in Parquet or ORC."""
    records.write.mode("append").partitionBy("form_id").format(layout).save(path)


def write_report(report: DataFrame, path: str) -> None:
    """A small report as one JSON lines file."""
    report.coalesce(1).write.mode("overwrite").json(path)
