"""Registered stream queries: the tables replayed as streams to their end (availableNow), then read."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from formharvest import workloads as wl
from formharvest.functions.html import fingerprint
from formharvest.operators import estimate
from formharvest.operators.dedupe import unique_bytes
from formharvest.oracles import on_t
from formharvest.plans.samples import plan_diagonal_random
from formharvest.session import scratch
from formharvest.sources import table_source as src
from formharvest.streaming import live
from formharvest.tables import table


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = f"{sf_dir}/events.parquet"
    return live.responses(spark, path, spark.read.parquet(path).schema)


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream of updates or whole results to its end; nothing of it passes through the driver.

    Every micro-batch writes its own folder, so one that is run again replaces what it wrote. ``complete``: the last
    batch's rows, ``update``: those of all batches.
    """
    spark = stream.sparkSession
    out, batches = scratch(spark, "stream-out"), []

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")
        batches.append(epoch)

    stream.writeStream.foreachBatch(write).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", scratch(spark, "stream-state")).start().awaitTermination()
    wanted = sorted(set(batches))[-1:] if mode == "complete" else sorted(set(batches))
    return spark.read.schema(stream.schema).parquet(*[f"{out}/epoch={e}" for e in wanted]) if wanted else spark.createDataFrame([], stream.schema)


def drain_to_files(stream: DataFrame) -> DataFrame:
    """Runs a stream to its end into Parquet (for results that grow with the input)."""
    spark = stream.sparkSession
    out = scratch(spark, "stream-out")
    stream.writeStream.format("parquet").outputMode("append").trigger(availableNow=True).option("checkpointLocation", scratch(spark, "stream-state")).start(out).awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def stream_dedupe_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drain_to_files(events(spark, sf_dir).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]))


def _counted(windowed: DataFrame) -> DataFrame:
    return windowed.select(F.unix_timestamp(F.col("w.start")).alias("start_s"), "event_type", "n", "cents")


def _amount() -> list:
    return [F.count(F.lit(1)).alias("n"), F.sum(F.floor(F.col("value") * 100)).cast("long").alias("cents")]


def _timed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events(spark, sf_dir).withColumn("at", F.timestamp_seconds(F.unix_micros(F.expr("make_timestamp(year(ts), month(ts), day(ts), hour(ts), minute(ts), second(ts), 'UTC')")) / 1_000_000))


def stream_tumbling_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = _timed(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.window("at", "1 hour").alias("w"), "event_type").agg(*_amount())
    return _counted(drain(own, "complete"))


def stream_sliding_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = _timed(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.window("at", "2 hours", "1 hour").alias("w"), "event_type").agg(*_amount())
    return _counted(drain(own, "complete"))


def stream_session_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = _timed(spark, sf_dir).groupBy(F.session_window("at", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(own, "complete").select(F.unix_timestamp(F.col("w.start")).alias("start_s"), "user_id", "n")


def stream_trajectory_w2b(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense workload's answers arrive as a stream; the repository they leave gives the batch trajectory."""
    w = wl.W2B
    plan = plan_diagonal_random(spark, w.sizes)
    columns = [F.expr(f.column).cast("int").alias(f"c{j}") for j, f in enumerate(w.factors)]
    rows = events(spark, sf_dir).filter(w.where).select(*columns, F.expr(w.text).alias("rec"), F.expr(w.key).alias("ord"))
    records = src.answer(rows, plan, w).select("query_idx", F.octet_length("rec").cast("long").alias("n_bytes"), fingerprint("rec").alias("fp"))
    repository = scratch(spark, "repository")
    live.follow(records, repository, scratch(spark, "stream-state")).awaitTermination()
    q = unique_bytes(live.load_absorbed(spark, repository), plan)
    t = estimate.trajectory(q.select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", "cycle", "u", F.col("u").alias("returned")), w.n, w.batch)
    return t.select("query_idx", "u", F.round("d", 3).alias("d"))


def stream_state_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running state per form, with users standing for forms and whole currency units for bytes."""
    rows = events(spark, sf_dir).select(F.col("user_id").alias("form_id"), F.col("event_id").alias("query_idx"), F.floor("value").alias("u"))
    seen = drain(live.running_state(rows), "update")
    return seen.groupBy("form_id").agg(F.max(F.struct("seen", "hits", "bytes", "empty_run")).alias("s")).select("form_id", "s.*")


def stream_static_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream-static join: events with the segment of a customer of the same number, counted."""
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = events(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return drain(joined, "complete")


_SECONDS = "CAST(floor(epoch(ts)) AS BIGINT)"


def registered() -> dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]]:
    amounts = "count(*) AS n, CAST(sum(CAST(floor(value * 100) AS BIGINT)) AS BIGINT) AS cents"
    return {
        "stream_dedupe_events": (stream_dedupe_events, "SELECT DISTINCT user_id, event_type FROM events"),
        "stream_tumbling_events": (stream_tumbling_events, f"SELECT {_SECONDS} // 3600 * 3600 AS start_s, event_type, {amounts} FROM events GROUP BY 1, 2"),
        "stream_sliding_events": (
            stream_sliding_events,
            f"SELECT start_s, event_type, {amounts} FROM (SELECT unnest([{_SECONDS} // 3600 * 3600, {_SECONDS} // 3600 * 3600 - 3600]) AS start_s, event_type, value FROM events) GROUP BY 1, 2",
        ),
        "stream_session_events": (
            stream_session_events,
            f"WITH e AS (SELECT user_id, {_SECONDS} AS s FROM events), f AS (SELECT *, CASE WHEN s - lag(s) OVER (PARTITION BY user_id ORDER BY s) <= 1800 THEN 0 ELSE 1 END AS b FROM e), "
            "g AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY s ROWS UNBOUNDED PRECEDING) AS k FROM f) SELECT min(s) AS start_s, user_id, count(*) AS n FROM g GROUP BY user_id, k",
        ),
        "stream_trajectory_w2b": (stream_trajectory_w2b, on_t(wl.W2B, "SELECT query_idx, u, round(d, 3) AS d FROM t")),
        "stream_state_users": (
            stream_state_users,
            "SELECT user_id AS form_id, count(*) AS seen, count(*) FILTER (value >= 1) AS hits, CAST(sum(CAST(floor(value) AS BIGINT)) AS BIGINT) AS bytes, "
            "count(*) FILTER (event_id > last) AS empty_run FROM (SELECT *, coalesce(max(CASE WHEN value >= 1 THEN event_id END) OVER (PARTITION BY user_id), -1) AS last FROM events) GROUP BY 1",
        ),
        "stream_static_events": (stream_static_events, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"),
    }
