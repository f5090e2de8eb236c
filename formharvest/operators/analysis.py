"""Outcome classes, productivity of choices, coverage of plans, comparison of methods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def productivity(t: DataFrame, upto_cycle: int = 2, measure: str = "u") -> DataFrame:
    """(factor_idx, choice, queries, mean_yield, lift, productive) over the first cycles.

    ``t`` has coords, cycle and the measure. Productive: lift above its factor's mean plus one standard deviation.
    """
    own = t.filter(F.col("cycle") <= upto_cycle).select("coords", F.col(measure).cast("double").alias("_y"))
    mean = own.agg(F.avg("_y").alias("_mean"))
    per = own.select("_y", F.posexplode("coords").alias("factor_idx", "choice")).groupBy("factor_idx", "choice").agg(F.count(F.lit(1)).alias("queries"), F.avg("_y").alias("mean_yield"))
    lifted = per.crossJoin(F.broadcast(mean)).withColumn("lift", F.col("mean_yield") / F.nullif(F.col("_mean"), F.lit(0.0))).drop("_mean")
    factor = Window.partitionBy("factor_idx")
    return lifted.withColumn("productive", F.coalesce(F.col("lift") > F.avg("lift").over(factor) + F.coalesce(F.stddev_samp("lift").over(factor), F.lit(0.0)), F.lit(False)))


def pair_productivity(t: DataFrame, upto_cycle: int = 2, measure: str = "u") -> DataFrame:
    """Two-way layout: (factor_a, choice_a, factor_b, choice_b, queries, mean_yield, interaction)."""
    own = t.filter(F.col("cycle") <= upto_cycle).select("query_idx", "coords", F.col(measure).cast("double").alias("_y"))
    singles = productivity(t, upto_cycle, measure).select("factor_idx", "choice", "mean_yield")
    a = own.select("query_idx", "coords", "_y", F.posexplode("coords").alias("factor_a", "choice_a"))
    both = a.select("_y", "factor_a", "choice_a", F.posexplode("coords").alias("factor_b", "choice_b")).filter("factor_a < factor_b")
    cells = both.groupBy("factor_a", "choice_a", "factor_b", "choice_b").agg(F.count(F.lit(1)).alias("queries"), F.avg("_y").alias("mean_yield"))
    mean = own.agg(F.avg("_y").alias("_mean"))
    one = singles.select(F.col("factor_idx").alias("factor_a"), F.col("choice").alias("choice_a"), F.col("mean_yield").alias("_a"))
    two = singles.select(F.col("factor_idx").alias("factor_b"), F.col("choice").alias("choice_b"), F.col("mean_yield").alias("_b"))
    joined = cells.join(one, ["factor_a", "choice_a"]).join(two, ["factor_b", "choice_b"]).crossJoin(F.broadcast(mean))
    return joined.select("factor_a", "choice_a", "factor_b", "choice_b", "queries", "mean_yield", (F.col("mean_yield") - F.col("_a") - F.col("_b") + F.col("_mean")).alias("interaction"))


def coverage(plan: DataFrame, sizes: list[int]) -> DataFrame:
    """(factor_idx, size, uncovered, least, most, gap): how evenly a plan uses the choices of every factor."""
    spark = plan.sparkSession
    choices = spark.createDataFrame([(j, s) for j, s in enumerate(sizes)], "factor_idx int, size int")
    every = choices.select("factor_idx", "size", F.explode(F.sequence(F.lit(0), F.col("size") - 1)).alias("choice"))
    used = plan.select(F.posexplode("coords").alias("factor_idx", "choice")).groupBy("factor_idx", "choice").agg(F.count(F.lit(1)).alias("n"))
    filled = every.join(used, ["factor_idx", "choice"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    return filled.groupBy("factor_idx", "size").agg(F.count_if(F.col("n") == 0).alias("uncovered"), F.min("n").alias("least"), F.max("n").alias("most")).withColumn("gap", F.col("most") - F.col("least"))


def source_cells(rows: DataFrame, factors: int) -> DataFrame:
    """(coords, records, bytes) of a source's rows (c0.., rec) by their combination of choices; rows outside the form's options are left out."""
    names = [f"c{j}" for j in range(factors)]
    own = rows.dropna(subset=names).groupBy(*names).agg(F.count(F.lit(1)).alias("records"), F.sum(F.octet_length("rec")).alias("bytes"))
    return own.select(F.array(*names).alias("coords"), "records", "bytes")


def source_coverage(plans: DataFrame, cells: DataFrame) -> DataFrame:
    """How evenly plans, rows of (method, coords), use the choices that a source holds, and what stands under those they don't use.

    (method, factor_idx, size, uncovered, least, most, gap, records, missed_records, missed_bytes), one row for each plan and factor.
    """
    held = cells.select(F.posexplode("coords").alias("factor_idx", "choice"), "records", "bytes").groupBy("factor_idx", "choice").agg(F.sum("records").alias("records"), F.sum("bytes").alias("bytes"))
    used = plans.select("method", F.posexplode("coords").alias("factor_idx", "choice")).groupBy("method", "factor_idx", "choice").agg(F.count(F.lit(1)).alias("n"))
    filled = held.crossJoin(F.broadcast(plans.select("method").distinct())).join(used, ["method", "factor_idx", "choice"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    missed = lambda c: F.coalesce(F.sum(F.when(F.col("n") == 0, F.col(c))), F.lit(0))
    return (
        filled.groupBy("method", "factor_idx")
        .agg(
            F.count(F.lit(1)).cast("int").alias("size"), F.count_if(F.col("n") == 0).alias("uncovered"), F.min("n").alias("least"), F.max("n").alias("most"),
            F.sum("records").alias("records"), missed("records").alias("missed_records"), missed("bytes").alias("missed_bytes"),
        )
        .withColumn("gap", F.col("most") - F.col("least"))
    )


def empty_constant(t: DataFrame, below: int = 1000) -> DataFrame:
    """(form_id, residue): the most frequent small residue, ties to the smaller - the constant size of answers without data."""
    counts = t.filter(F.col("u") < below).groupBy("form_id", "u").agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("form_id").agg(F.max(F.struct(F.col("n"), (-F.col("u")).alias("m"))).alias("s")).select("form_id", (-F.col("s.m")).alias("residue"), F.col("s.n").alias("n"))


def is_empty_result(u: Column, constant: Column | int) -> Column:
    return u <= constant


def needs_text_values(t: DataFrame, batch: int) -> DataFrame:
    """(form_id, needs_text): default and all samples empty: a required text field wants the user's values."""
    return t.filter(F.col("query_idx") <= batch).groupBy("form_id").agg(F.bool_and(F.col("returned") == 0).alias("needs_text"))


def failure_report(http: DataFrame, timeout_ms: int = 60_000) -> DataFrame:
    """(form_id, failures, first_query, first_reason): server errors and abnormal delays; the crawl aborts at the first."""
    reason = F.when(F.col("status") >= 400, F.concat(F.lit("http "), F.col("status").cast("string"))).when(F.col("elapsed_ms") > timeout_ms, F.lit("timeout"))
    bad = http.withColumn("_r", reason).filter(F.col("_r").isNotNull())
    return bad.groupBy("form_id").agg(F.count(F.lit(1)).alias("failures"), F.min(F.struct("query_idx", "_r")).alias("s")).select("form_id", "failures", F.col("s.query_idx").alias("first_query"), F.col("s._r").alias("first_reason"))


def outcome(status: Column, elapsed_ms: Column, returned: Column, complete: Column, text_needed: Column, timeout_ms: int = 60_000) -> Column:
    """Class of one query's response: failure, missing_field, no_records, default_all, default_partial or records."""
    return (
        F.when((status >= 400) | (elapsed_ms > timeout_ms), "failure")
        .when(text_needed & (returned == 0), "missing_field")
        .when(returned == 0, "no_records")
        .when(complete, "default_all")
        .when(~complete, "default_partial")
        .otherwise("records")
    )


def flag_confusion(t: DataFrame, truth: str = "true_new") -> DataFrame:
    """(form_id, hits, false_new, missed, quiet): a newness flag against "holds an unseen row"."""
    return t.groupBy("form_id").agg(
        F.count_if(F.col("is_new") & F.col(truth)).alias("hits"), F.count_if(F.col("is_new") & ~F.col(truth)).alias("false_new"), F.count_if(~F.col("is_new") & F.col(truth)).alias("missed"), F.count_if(~F.col("is_new") & ~F.col(truth)).alias("quiet")
    )


def decision_report(decisions: DataFrame) -> DataFrame:
    """(forms, complete, right, falsely_complete, too_strict) from rows of (complete, truly_complete)."""
    said, true = F.col("complete"), F.col("truly_complete")
    return decisions.agg(F.count(F.lit(1)).alias("forms"), F.count_if(said).alias("complete"), F.count_if(said == true).alias("right_decisions"), F.count_if(said & ~true).alias("falsely_complete"), F.count_if(~said & true).alias("too_strict"))


def request_report(pages: DataFrame, form_id: int) -> DataFrame:
    """(query_idx, requests, next_links, elapsed_ms, html_bytes) from page rows with the fixed latency."""
    from formharvest.sources.table_source import latency_ms

    return pages.groupBy("query_idx").agg(
        F.count(F.lit(1)).alias("requests"), (F.count(F.lit(1)) - 1).alias("next_links"), F.sum(latency_ms(form_id, F.col("query_idx"), F.col("page_no"))).alias("elapsed_ms"), F.sum(F.octet_length("html")).cast("long").alias("html_bytes")
    )
