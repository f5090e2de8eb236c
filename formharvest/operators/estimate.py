"""Newness rules, the trajectory of a crawl, size estimates with their limit, and resources.

All work on one small row per query; every running value is a window over the queries of one form, so many
forms run side by side. The queries of a form larger than ``BLOCK`` are cut into blocks: running values go
block by block with offsets from the blocks' totals, frames reach into a copy of the block before's end.
"""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

BIG = 1000
#: One-sided 95 % of the normal distribution, as commonly rounded.
Z95 = 1.645
#: Queries of a form that one window may hold; larger forms are cut into blocks of so many.
BLOCK = 100_000


def _w(*keys: str) -> Window:
    return Window.partitionBy("form_id", *keys).orderBy("query_idx")


def _last(n: int, *keys: str) -> Window:
    return _w(*keys).rowsBetween(-(n - 1), 0)


def new_by_size(u: Column | str, big: int = BIG) -> Column:
    return (F.col(u) if isinstance(u, str) else u) >= big


def smallest_before(batch: int, basis: str = "unique", keys: tuple[str, ...] = ()) -> Column:
    """M: the least residue (or least returned size) of the ``batch`` queries before; 0 without any."""
    column = {"unique": "u", "returned": "returned"}[basis]
    return F.coalesce(F.min(column).over(_w(*keys).rowsBetween(-batch, -1)), F.lit(0))


def new_by_order(batch: int, basis: str = "unique", keys: tuple[str, ...] = ()) -> Column:
    return F.col("u") > smallest_before(batch, basis, keys)


def is_new(batch: int, big: int = BIG, basis: str = "unique", keys: tuple[str, ...] = ()) -> Column:
    """Size rule, then order rule."""
    return F.when(new_by_size("u", big), True).otherwise(new_by_order(batch, basis, keys))


def new_by_share(share: float = 0.05) -> Column:
    return F.coalesce(F.col("u") / F.nullif(F.col("returned"), F.lit(0)) >= share, F.lit(False))


def new_naive() -> Column:
    return F.col("u") > 0


#: Each takes the batch and the columns that, with the form, divide the windows.
RULES = {
    "combined": lambda c, k=(): is_new(c, keys=k), "size": lambda c, k=(): new_by_size("u"), "order": lambda c, k=(): new_by_order(c, keys=k),
    "returned": lambda c, k=(): new_by_order(c, "returned", k), "share": lambda c, k=(): new_by_share(), "naive": lambda c, k=(): new_naive(),
}


def _with_halo(t: DataFrame, block: int, reach: int) -> DataFrame:
    """Adds _at, the row's block, and _own; the last ``reach`` queries of a block also stand, not owned, in the next one.

    Frames of at most ``reach`` rows before a row are then whole inside its block. Queries are numbered without gaps.
    """
    at = F.floor((F.col("query_idx") - 1) / block)
    ahead = F.floor((F.col("query_idx") - 1 + reach) / block)
    return t.withColumn("_home", at).withColumn("_at", F.explode(F.sequence("_home", ahead))).withColumn("_own", F.col("_at") == F.col("_home")).drop("_home")


def _running(t: DataFrame, block: int, sums: dict[str, str], tops: dict[str, str]) -> DataFrame:
    """Running sums and maxima (new column -> column) over each form's queries, block by block: the blocks' own totals are few."""
    t = t.withColumn("_at", F.floor((F.col("query_idx") - 1) / block))
    totals = t.groupBy("form_id", "_at").agg(*[F.sum(c).alias("_before_" + out) for out, c in sums.items()], *[F.max(c).alias("_before_" + out) for out, c in tops.items()])
    before = Window.partitionBy("form_id").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.withColumns({"_before_" + o: F.coalesce(F.sum("_before_" + o).over(before), F.lit(0)) for o in sums} | {"_before_" + o: F.max("_before_" + o).over(before) for o in tops})
    t = t.withColumns({o: F.sum(c).over(_w("_at")) for o, c in sums.items()} | {o: F.max(c).over(_w("_at")) for o, c in tops.items()}).join(totals, ["form_id", "_at"])
    return t.withColumns({o: F.col(o) + F.col("_before_" + o) for o in sums} | {o: F.greatest(o, "_before_" + o) for o in tops}).drop("_at", *["_before_" + o for o in (*sums, *tops)])


def z_of(confidence: float) -> float:
    return Z95 if confidence == 0.95 else NormalDist().inv_cdf(confidence)


def trajectory(
    per_query: DataFrame, n: int, batch: int, rule: str = "combined", confidence: float = 0.95, ddof: int = 1, cycles: int = 2, default_bytes: int = 0,
    count_default: bool = False, yield_basis: str = "per_query", clip: bool = False, block: int = BLOCK,
) -> DataFrame:
    """One row per query: newness, chances, observed bytes, estimate, limit, ratios, run of empty queries.

    ``per_query``: form_id, query_idx, cycle, u, returned. The estimate adds, for each of the n - i unseen
    queries, the chance of new data times the mean yield; caveat (kept as published): that mean is over *all*
    queries, so a sparse source counts emptiness twice and looks more complete than it is -
    ``yield_basis="per_success"`` takes the mean over successful queries instead. ``count_default`` counts the
    default query in i and in the successes.
    """
    extra = 1 if count_default else 0
    window = cycles * batch
    split = n > block
    keys = ("_at",) if split else ()
    halo = (lambda x, reach: _with_halo(x, max(block, window), reach)) if split else (lambda x, reach: x)
    own = (lambda x: x.filter("_own").drop("_at", "_own")) if split else (lambda x: x)
    t = halo(per_query, batch).withColumn("m", smallest_before(batch, keys=keys)).withColumn("is_new", RULES[rule](batch, keys))
    t = own(t).withColumns({"_hit": F.col("is_new").cast("int"), "_one": F.lit(1), "_i": F.col("query_idx") + extra, "_new_at": F.when(F.col("is_new"), F.col("query_idx"))})
    sums, tops = {"o": "u", "_hits": "_hit", "_place": "_one"}, {"_last_new": "_new_at"}
    if split:
        t = _running(t, max(block, window), sums, tops)
    else:
        t = t.withColumns({o: F.sum(c).over(_w()) for o, c in sums.items()} | {o: F.max(c).over(_w()) for o, c in tops.items()})
    t = t.withColumn("o", F.col("o") + default_bytes).withColumn("_hits", F.col("_hits") + (1 if count_default and default_bytes else 0))
    t = halo(t.withColumn("p", F.col("_hits") / F.col("_i")), window).withColumn("p_win", F.avg("_hit").over(_last(window, *keys)))
    spread = F.stddev_samp("p") if ddof else F.stddev_pop("p")
    t = own(t.withColumn("sigma", F.coalesce(spread.over(_last(window, *keys)), F.lit(0.0))))
    t = t.withColumn("sigma", F.when(F.isnan("sigma"), 0.0).otherwise(F.col("sigma")))
    weight = (F.lit(n) - F.col("query_idx")) / (F.col("_i") if yield_basis == "per_query" else F.greatest(F.col("_hits"), F.lit(1)))
    upper = F.col("p") + z_of(confidence) * F.col("sigma")
    upper = F.least(upper, F.lit(1.0)) if clip else upper
    t = t.withColumn("d", F.col("o") * (1 + weight * F.col("p"))).withColumn("d_limit", F.col("o") * (1 + weight * upper)).withColumn("d_win", F.col("o") * (1 + weight * F.col("p_win")))
    share = lambda d: F.when(F.col("o") > 0, F.col("o") / F.col(d)).when(F.col("query_idx") >= n, 1.0).otherwise(0.0)
    t = t.withColumns({"ratio": share("d"), "ratio_limit": share("d_limit"), "ratio_win": share("d_win")})
    run = F.col("query_idx") - F.coalesce("_last_new", F.col("query_idx") - F.col("_place"))
    t = t.withColumn("empty_run", run.cast("long"))
    return t.drop("_hit", "_one", "_i", "_hits", "_place", "_new_at", "_last_new")


def running_sum_two_level(per_query: DataFrame, value: str, out: str) -> DataFrame:
    """Running sum of one giant form without one giant window: sums per cycle are few, their running totals are
    offsets for windows within each cycle. Needs form_id, cycle, query_idx."""
    totals = per_query.groupBy("form_id", "cycle").agg(F.sum(value).alias("_t"))
    offsets = totals.withColumn("_off", F.coalesce(F.sum("_t").over(Window.partitionBy("form_id").orderBy("cycle").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_t")
    inside = F.sum(value).over(Window.partitionBy("form_id", "cycle").orderBy("query_idx"))
    return per_query.withColumn("_in", inside).join(offsets, ["form_id", "cycle"]).withColumn(out, F.col("_in") + F.col("_off")).drop("_in", "_off")


def default_is_complete(t: DataFrame, batch: int) -> DataFrame:
    """(form_id, complete): none of the first ``batch`` samples was new."""
    return t.filter(F.col("query_idx") <= batch).groupBy("form_id").agg((~F.bool_or("is_new")).alias("complete"))


def default_is_complete_by_subset(relations: DataFrame, form_id: int) -> DataFrame:
    """(form_id, complete): every sampled answer is equal to the default's or part of it - the rule on records instead of bytes."""
    inside = F.col("relation").isin("equal", "subsumed")
    return relations.agg(F.coalesce(F.bool_and(inside), F.lit(True)).alias("complete")).select(F.lit(form_id).cast("long").alias("form_id"), "complete")


def default_confidence(t: DataFrame, batch: int, confidence: float = 0.95) -> DataFrame:
    """(form_id, samples, new_samples, upper): with no success in m samples the chance of success is at most
    1 - (1 - confidence)^(1/m); null where a sample was new."""
    own = t.filter(F.col("query_idx") <= batch).groupBy("form_id").agg(F.count(F.lit(1)).alias("samples"), F.count_if("is_new").alias("new_samples"))
    return own.withColumn("upper", F.when(F.col("new_samples") == 0, 1 - F.pow(F.lit(1 - confidence), 1 / F.col("samples"))))


def samples_for(confidence: float, epsilon: float) -> int:
    """Empty samples needed to bound the chance of success by epsilon."""
    from math import ceil, log

    return ceil(log(1 - confidence) / log(1 - epsilon))


def preflight(per_query: DataFrame, n: int, samples: int, basis: str = "html_bytes") -> DataFrame:
    """(form_id, samples, space_bytes, remaining_ms): maximum space and remaining time from the first samples.

    ``per_query``: query_idx, ``basis`` (bytes of a query), elapsed_ms (of all its requests).
    """
    own = per_query.filter(F.col("query_idx") <= samples).groupBy("form_id").agg(F.count(F.lit(1)).alias("samples"), F.sum(basis).alias("b"), F.sum("elapsed_ms").alias("t"))
    return own.select("form_id", "samples", (F.lit(n) * F.col("b") / F.col("samples")).alias("space_bytes"), (F.col("t") * (F.lit(n) - F.col("samples")) / F.col("samples")).alias("remaining_ms"))


def accuracy(t: DataFrame, source_bytes: int | None = None) -> DataFrame:
    """Adds true_share (of the reachable bytes), error of the estimate, and whether the limit holds, against full enumeration.

    With ``source_bytes`` also source_share: a source that caps its answers holds bytes that no query reaches.
    """
    total = t.groupBy("form_id").agg(F.sum("u").alias("reachable"))
    if source_bytes is not None:
        t = t.withColumn("source_share", F.col("o") / F.lit(source_bytes))
    return t.join(F.broadcast(total), "form_id").withColumns(
        {"true_share": F.col("o") / F.nullif(F.col("reachable"), F.lit(0)), "error": F.abs(F.col("d") - F.col("reachable")) / F.nullif(F.col("reachable"), F.lit(0)), "limit_holds": F.col("d_limit") >= F.col("reachable") - 1e-6}
    )


def variance_by_cycle(t: DataFrame) -> DataFrame:
    """Mean and spread of the cumulative and the windowed estimate within each cycle."""
    return t.groupBy("form_id", "cycle").agg(
        F.avg("d").alias("mean_cumulative"), F.coalesce(F.stddev_samp("d"), F.lit(0.0)).alias("sd_cumulative"), F.avg("d_win").alias("mean_windowed"), F.coalesce(F.stddev_samp("d_win"), F.lit(0.0)).alias("sd_windowed")
    )
