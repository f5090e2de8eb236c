"""Duplicate records: groups, first occurrences, comparison with a repository and with the default answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def duplicate_groups(records: DataFrame) -> DataFrame:
    """(fp, n, first_query): hashes that occur more than once. Partial aggregation takes hot records map-side."""
    return records.groupBy("fp").agg(F.count(F.lit(1)).alias("n"), F.min("query_idx").alias("first_query")).filter("n > 1")


def first_occurrence(records: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """(keys, fp, first_query_idx, first_page_no, first_rec_no, n_bytes): the earliest place of every record.

    Equal to processing the queries one by one for any fixed plan. Only fixed-width columns are shuffled, no text.
    """
    place = F.struct("query_idx", "page_no", "rec_no")
    out = records.groupBy(*keys, "fp").agg(F.min(place).alias("_p"), F.min("n_bytes").alias("n_bytes"))
    return out.select(*keys, "fp", F.col("_p.query_idx").alias("first_query_idx"), F.col("_p.page_no").alias("first_page_no"), F.col("_p.rec_no").alias("first_rec_no"), "n_bytes")


def new_records(records: DataFrame, repository: DataFrame) -> DataFrame:
    """First occurrences that the repository doesn't hold."""
    return first_occurrence(records).join(repository.select("fp"), "fp", "left_anti")


def save_repository(new: DataFrame, table: str, buckets: int = 16) -> None:
    """Appends records to the repository table, bucketed by hash so that later anti joins don't shuffle it."""
    new.write.mode("append").format("parquet").bucketBy(buckets, "fp").sortBy("fp").saveAsTable(table)


def load_repository(spark: SparkSession, table: str) -> DataFrame:
    return spark.table(table)


def relation_to_default(records: DataFrame, default: DataFrame) -> DataFrame:
    """(query_idx, n, shared, relation): is each answer equal to, subsumed by, overlapping with or disjoint from the default answer?"""
    own = records.select("query_idx", "fp").distinct()
    held = default.select("fp").distinct().withColumn("_held", F.lit(1))
    total = held.agg(F.count(F.lit(1)).alias("default_n"))
    counts = own.join(held, "fp", "left").groupBy("query_idx").agg(F.count(F.lit(1)).alias("n"), F.count("_held").alias("shared")).crossJoin(F.broadcast(total))
    relation = (
        F.when((F.col("n") == F.col("shared")) & (F.col("n") == F.col("default_n")), "equal")
        .when(F.col("n") == F.col("shared"), "subsumed")
        .when(F.col("shared") > 0, "overlapping")
        .otherwise("disjoint")
    )
    return counts.select("query_idx", "n", "shared", relation.alias("relation"))


def new_rows(answers: DataFrame, held: DataFrame, keys: list[str]) -> DataFrame:
    """Structured comparison: per query, rows whose keys aren't held and weren't returned by an earlier query."""
    fresh = answers.join(held.select(*keys).distinct(), keys, "left_anti")
    return fresh.groupBy(*keys).agg(F.min("query_idx").alias("query_idx")).groupBy("query_idx").agg(F.count(F.lit(1)).alias("new_rows"))


def unique_bytes(first: DataFrame, plan: DataFrame) -> DataFrame:
    """The plan's rows with u: bytes of records first seen by each query (0 where there are none)."""
    sums = first.groupBy(F.col("first_query_idx").alias("query_idx")).agg(F.sum("n_bytes").alias("u"))
    return plan.join(sums, "query_idx", "left").withColumn("u", F.coalesce("u", F.lit(0)).cast("long"))
