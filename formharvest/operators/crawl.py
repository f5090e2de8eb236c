"""Crawls: the whole simulation in one plan, and the live loop batch by batch."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from formharvest.functions.html import fingerprint
from formharvest.operators import estimate
from formharvest.operators.dedupe import unique_bytes
from formharvest.operators.stopping import StopPolicy, first_stop
from formharvest.plans.samples import plan_diagonal_random, plan_directed
from formharvest.sources import table_source as src
from formharvest.workloads import Workload


def records_of(answers: DataFrame) -> DataFrame:
    """Answers as records without the detour over HTML: (query_idx, page_no, rec_no, n_bytes, fp)."""
    return answers.select("query_idx", F.lit(1).alias("page_no"), F.lit(1).alias("rec_no"), F.octet_length("rec").cast("long").alias("n_bytes"), fingerprint("rec").alias("fp"))


def simulate(spark: SparkSession, sf_dir: str, w: Workload, plan: DataFrame | None = None, cap: int | None = None, skip_default: bool = True) -> DataFrame:
    """(form_id, query_idx, cycle, coords, u, returned, rows): all planned queries answered and deduplicated in one job.

    Query 0 is the default; its records come first and are not in the output unless ``skip_default`` is off.
    A plan doesn't depend on answers, so stopping is only where to cut.
    """
    plan = plan_diagonal_random(spark, w.sizes) if plan is None else plan
    source = src.rows(spark, sf_dir, w)
    answers = src.answer(source, plan, w)
    answers = src.capped(answers, cap) if cap else answers
    if w.default != "none":
        answers = answers.unionByName(src.default_answer(source, w))
    records = records_of(answers)
    place = records.groupBy("fp").agg(F.min("query_idx").alias("first_query_idx"), F.min("n_bytes").alias("n_bytes"))
    sizes = records.groupBy("query_idx").agg(F.sum("n_bytes").alias("returned"), F.count(F.lit(1)).alias("rows"))
    issued = plan
    if not skip_default:
        issued = plan.unionByName(spark.createDataFrame([(0, 0, [])], "query_idx long, cycle int, coords array<int>"))
    out = unique_bytes(place, issued).join(sizes, "query_idx", "left")
    return out.select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", "cycle", "coords", "u", F.coalesce("returned", F.lit(0)).cast("long").alias("returned"), F.coalesce("rows", F.lit(0)).cast("long").alias("rows"))


def run(spark: SparkSession, sf_dir: str, w: Workload, plan: DataFrame | None = None, **options: object) -> DataFrame:
    """Trajectory of the full plan."""
    return estimate.trajectory(simulate(spark, sf_dir, w, plan), w.n, w.batch, **options)


def decide_default(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """(form_id, complete) from the default query and one batch of covering samples."""
    plan = plan_diagonal_random(spark, w.sizes, w.batch)
    return estimate.default_is_complete(estimate.trajectory(simulate(spark, sf_dir, w, plan), w.n, w.batch), w.batch)


def truth(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """(form_id, truly_complete): does any row that some query returns stay outside the default answer?"""
    source = src.rows(spark, sf_dir, w)
    inside = source.filter(" AND ".join(f"c{j} IS NOT NULL" for j, f in enumerate(w.factors) if not f.blank) or "true")
    missing = inside.select(fingerprint("rec").alias("fp")).join(src.default_answer(source, w).select(fingerprint("rec").alias("fp")), "fp", "left_anti")
    return missing.agg(F.count(F.lit(1)).alias("n")).select(F.lit(w.form_id).cast("long").alias("form_id"), (F.col("n") == 0).alias("truly_complete"))


def phases(t: DataFrame, n: int, batch: int, policy: StopPolicy) -> DataFrame:
    """The three phases read off a trajectory, one row per form.

    (form_id, complete, space_bytes, stop_idx, reason, bytes): the default query's answer is complete if none of the
    first ``batch`` samples was new - then the crawl halts there; else the space that all answers may need
    is foretold from the samples, and the crawl goes on, batch by batch, to the first threshold.
    """
    decided = t.filter(F.col("query_idx") <= batch).groupBy("form_id").agg((~F.bool_or("is_new")).alias("complete"), (F.lit(n) * F.sum("returned") / F.count(F.lit(1))).alias("space_bytes"))
    ended = decided.join(first_stop(t, n, batch, policy).select("form_id", "stop_idx", "reason"), "form_id", "left")
    ended = ended.withColumn("stop_idx", F.when(F.col("complete"), F.lit(min(batch, n)).cast("long")).otherwise(F.col("stop_idx")))
    ended = ended.withColumn("reason", F.when(F.col("complete"), "default_complete").otherwise(F.col("reason")))
    held = t.select("form_id", F.col("query_idx").alias("stop_idx"), F.col("o").cast("long").alias("bytes"))
    return ended.join(held, ["form_id", "stop_idx"], "left").select("form_id", "complete", "space_bytes", "stop_idx", "reason", "bytes")


def three_phase(spark: SparkSession, sf_dir: str, w: Workload, policy: StopPolicy, plan: DataFrame | None = None) -> DataFrame:
    """``phases`` of a simulated crawl."""
    return phases(run(spark, sf_dir, w, plan), w.n, w.batch, policy)


@dataclass
class LiveState:
    """Where a live crawl keeps what it has: a folder of Parquet per cycle for records and for the log. No lineage grows."""

    repository: str
    log: str

    def answers(self, cycle: int) -> str:
        return f"{self.log}-answers/{cycle:06d}"

    def records(self, cycle: int) -> str:
        return f"{self.repository}/{cycle:06d}"

    def entries(self, cycle: int) -> str:
        return f"{self.log}/{cycle:06d}"

    def done(self, spark: SparkSession, cycle: int) -> bool:
        """Was the cycle's last write finished?"""
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.entries(cycle)}/_SUCCESS")
        return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path)


RECORDS = "fp string, first_query_idx long, n_bytes long"
LOG = "form_id long, query_idx long, cycle int, coords array<int>, u long, returned long, rows long"


def live(
    spark: SparkSession, w: Workload, fetch: Callable[[DataFrame], DataFrame], state: LiveState, policy: StopPolicy, seed: int = 7, directed: bool = False, max_cycles: int | None = None,
    default: Callable[[], DataFrame] | None = None, halt_if_complete: bool = True, plan: DataFrame | None = None,
) -> DataFrame:
    """Live crawl in three phases: the default query, a batch of samples, then batch by batch to a threshold.

    ``default`` asks the default query and returns (rec); its records are held before the first sample, so that they are
    credited to it. If no sample of the first batch is new, the crawl halts (unless ``halt_if_complete`` is off).
    ``fetch`` turns (query_idx, coords) into (query_idx, rec): a real client or a simulation. A site is asked
    once for each query: a batch's answers are written (as hashes and sizes) before anything is made of them.

    Every cycle has its own folders, written over as a whole, and counts as done when its log is there. So a crawl that
    was broken off goes on at its first undone cycle when called again with the same state, and a repeated
    cycle changes nothing. Only the small log comes back to the driver. ``directed`` chooses later batches by
    productivity after two covering cycles; ``plan`` replaces the randomised diagonal. Returns the trajectory.
    """
    from formharvest.operators.analysis import productivity

    def log_until(cycle: int) -> DataFrame:
        return spark.read.schema(LOG).parquet(*[state.entries(i) for i in range(1, cycle + 1)])

    def keep(answers: DataFrame, cycle: int) -> DataFrame:
        asked = answers.select("query_idx", F.octet_length("rec").cast("long").alias("n_bytes"), fingerprint("rec").alias("fp"))
        asked.write.mode("overwrite").parquet(state.answers(cycle))
        records = spark.read.schema("query_idx long, n_bytes long, fp string").parquet(state.answers(cycle))
        new = records.groupBy("fp").agg(F.min("query_idx").alias("first_query_idx"), F.min("n_bytes").alias("n_bytes"))
        before = [state.records(i) for i in range(0 if default else 1, cycle)]
        if before:
            new = new.join(spark.read.schema(RECORDS).parquet(*before).select("fp"), "fp", "left_anti")
        new.select("fp", "first_query_idx", "n_bytes").write.mode("overwrite").parquet(state.records(cycle))
        return records

    if default and not state.done(spark, 1):
        keep(default().select(F.lit(0).cast("long").alias("query_idx"), "rec"), 0)
    cycle = 0
    while True:
        cycle += 1
        first = (cycle - 1) * w.batch
        count = min(w.batch, w.n - first)
        if not state.done(spark, cycle):
            if directed and cycle > 2:
                done = log_until(cycle - 1)
                rows = [r["coords"] for r in plan_directed(spark, w.sizes, productivity(done), done, count, seed).collect()]  # one batch
                batch = spark.createDataFrame([(first + i + 1, cycle, c) for i, c in enumerate(rows)], "query_idx long, cycle int, coords array<int>")
            else:
                whole = plan_diagonal_random(spark, w.sizes, first + count, seed) if plan is None else plan
                batch = whole.filter((F.col("query_idx") > first) & (F.col("query_idx") <= first + count))
            records = keep(fetch(batch.select("query_idx", "coords")), cycle)
            sizes = records.groupBy("query_idx").agg(F.sum("n_bytes").alias("returned"), F.count(F.lit(1)).alias("rows"))
            entry = unique_bytes(spark.read.schema(RECORDS).parquet(state.records(cycle)), batch).join(sizes, "query_idx", "left")
            entry = entry.select(F.lit(w.form_id).cast("long").alias("form_id"), "query_idx", "cycle", "coords", "u", F.coalesce("returned", F.lit(0)).cast("long").alias("returned"), F.coalesce("rows", F.lit(0)).cast("long").alias("rows"))
            entry.write.mode("overwrite").parquet(state.entries(cycle))
        t = estimate.trajectory(log_until(cycle), w.n, w.batch)
        if first + count >= w.n or cycle == max_cycles:
            return t
        if cycle == 1 and default and halt_if_complete and estimate.default_is_complete(t, w.batch).head()["complete"]:
            return t
        if first_stop(t, w.n, w.batch, policy).head() is not None:
            return t
