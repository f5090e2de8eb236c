"""Crawls as streams: responses arrive in micro-batches, state is bounded or on storage."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState

from formharvest.operators import estimate
from formharvest.operators.dedupe import unique_bytes
from formharvest.operators.stopping import StopPolicy, first_stop

REPOSITORY = "fp string, first_query_idx long, n_bytes long"


def responses(spark: SparkSession, path: str, schema: object, files_per_trigger: int = 1) -> DataFrame:
    """A folder of Parquet responses, or one file of a folder, as a stream."""
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(hadoop).isDirectory():
        return reader.parquet(path)
    folder, _, name = path.rpartition("/")
    return reader.option("pathGlobFilter", name).parquet(folder)


def dedupe_bounded(stream: DataFrame, keys: list[str], time: str, delay: str) -> DataFrame:
    """First arrivals with state only for the watermark's span; a copy that comes later is let through."""
    return stream.withWatermark(time, delay).dropDuplicatesWithinWatermark(keys)


def absorb(repository: str) -> Callable[[DataFrame, int], None]:
    """foreachBatch: adds the batch's unseen records (fp, query_idx, n_bytes) to the repository.

    Each batch writes its own folder, so a batch that is run again replaces what it wrote before. Within a
    batch the smallest query gets the record; across batches the first arrival does. (A late response is
    therefore credited differently from the batch form, which goes by query number alone.)
    """

    def run(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        new = batch.groupBy("fp").agg(F.min("query_idx").alias("first_query_idx"), F.min("n_bytes").alias("n_bytes"))
        if epoch:
            paths = [f"{repository}/epoch={e}" for e in range(epoch)]
            new = new.join(spark.read.schema(REPOSITORY).parquet(*paths).select("fp"), "fp", "left_anti")
        new.write.mode("overwrite").parquet(f"{repository}/epoch={epoch}")

    return run


def load_absorbed(spark: SparkSession, repository: str) -> DataFrame:
    return spark.read.schema(REPOSITORY).parquet(f"{repository}/epoch=*")


def follow(stream: DataFrame, repository: str, checkpoint: str, available_now: bool = True) -> StreamingQuery:
    """Starts absorbing a stream of (query_idx, fp, n_bytes)."""
    writer = stream.writeStream.foreachBatch(absorb(repository)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def stop_when(plan: DataFrame, n: int, batch: int, policy: StopPolicy, repository: str, form_id: int, stop: Callable[[], None]) -> Callable[[DataFrame, int], None]:
    """foreachBatch: absorbs, then calls ``stop`` once the policy fires on the cycles answered so far."""
    inner = absorb(repository)

    def run(data: DataFrame, epoch: int) -> None:
        inner(data, epoch)
        spark = data.sparkSession
        held = spark.read.schema(REPOSITORY).parquet(*[f"{repository}/epoch={e}" for e in range(epoch + 1)])
        reached = held.agg(F.max("first_query_idx")).head()[0] or 0
        issued = plan.filter(F.col("query_idx") <= reached)
        q = unique_bytes(held, issued).select(F.lit(form_id).cast("long").alias("form_id"), "query_idx", "cycle", "u", F.col("u").alias("returned"))
        if first_stop(estimate.trajectory(q, n, batch), n, batch, policy).head() is not None:
            stop()

    return run


def running_state(stream: DataFrame) -> DataFrame:
    """Per form: queries seen, queries with new data, bytes, current run of empties - from (form_id, query_idx, u).

    The answers may come in any order, over micro-batches and over the Arrow batches of one of them: kept are the last
    query with new data and the empty ones behind it, since a later arrival may end the run anywhere among these.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        seen, hits, size, last, behind = state.get if state.exists else (0, 0, None, -1, [])
        behind = np.asarray(behind, np.int64)
        for batch in batches:
            new, known = batch["u"] > 0, batch["u"].dropna()
            seen, hits = seen + len(batch), hits + int(new.sum())
            size = (size or 0) + int(known.sum()) if len(known) else size
            last = max(last, int(batch["query_idx"][new].max())) if batch["query_idx"][new].notna().any() else last
            behind = np.concatenate([behind, batch["query_idx"][~new].dropna().to_numpy(np.int64)])
            behind = behind[behind > last]
        state.update((seen, hits, size, last, behind.tolist()))
        yield pd.DataFrame({"form_id": [key[0]], "seen": [seen], "hits": [hits], "bytes": [size], "empty_run": [len(behind)]})

    schema = "form_id long, seen long, hits long, bytes long, empty_run long"
    return stream.groupBy("form_id").applyInPandasWithState(step, schema, "seen long, hits long, bytes long, last long, behind array<long>", "update", "NoTimeout")
