"""Query plans over a form's search space: which combinations to submit, in which order.

Every plan is a table (query_idx from 1, cycle, coords array<int>). The index-arithmetic plans are made from
``spark.range`` without shuffle, so the space itself is never written down.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from formharvest.plans.space import Walk, batch_size, seeded_order, space_size

#: Largest space that the exact greedy plan searches; beyond, ``greedy`` raises an error and ``plan_covering`` takes the diagonal.
EXACT_LIMIT = 20_000


def _cycle(batch: int) -> Column:
    return F.ceil(F.col("query_idx") / F.lit(batch)).cast("int")


def _numbered(frame: DataFrame, sizes: list[int]) -> DataFrame:
    return frame.withColumn("cycle", _cycle(batch_size(sizes))).select("query_idx", "cycle", "coords")


def decode(k: Column, sizes: list[int]) -> Column:
    """Combination k in mixed radix, the last factor fastest."""
    parts, rest = [], k
    for size in reversed(sizes):
        parts.append((rest % F.lit(size)).cast("int"))
        rest = F.call_function("div", rest, F.lit(size))
    return F.array(*reversed(parts)) if parts else F.array().cast("array<int>")


def _count(sizes: list[int], count: int | None) -> int:
    n = space_size(sizes)
    return n if count is None else min(count, n)


def plan_exhaustive(spark: SparkSession, sizes: list[int]) -> DataFrame:
    """All combinations."""
    frame = spark.range(space_size(sizes)).select((F.col("id") + 1).alias("query_idx"), decode(F.col("id"), sizes).alias("coords"))
    return _numbered(frame, sizes)


def plan_random(spark: SparkSession, sizes: list[int], count: int, seed: int) -> DataFrame:
    """Plain random combinations without repetition: the ``count`` smallest hashes (a top-k, no full sort)."""
    pool = spark.range(space_size(sizes)).select(decode(F.col("id"), sizes).alias("coords"))
    order = F.md5(F.concat(F.lit(f"{seed}:"), F.concat_ws(",", F.col("coords").cast("array<string>"))))
    top = pool.withColumn("_h", order).orderBy("_h").limit(_count(sizes, count))
    return _numbered(top.select(F.row_number().over(Window.orderBy("_h")).cast("long").alias("query_idx"), "coords"), sizes)


def plan_regular(spark: SparkSession, sizes: list[int], count: int | None = None) -> DataFrame:
    """Regular covering plan: the diagonal walk with choices in their given order."""
    coords = F.array(*Walk.of(sizes).columns(F.col("id")))
    return _numbered(spark.range(_count(sizes, count)).select((F.col("id") + 1).alias("query_idx"), coords.alias("coords")), sizes)


def orders_of(sizes: list[int], seed: int) -> tuple[list[list[int]], list[list[int]]]:
    walk = Walk.of(sizes)
    return [seeded_order(s, seed, j) for j, s in enumerate(sizes)], [seeded_order(r, seed, "s", j) for j, r in enumerate(walk.radices)]


def plan_diagonal_random(spark: SparkSession, sizes: list[int], count: int | None = None, seed: int = 7) -> DataFrame:
    """Randomised covering plan at any scale: the walk with the choices and shifts of every factor permuted by a seed."""
    orders, shifts = orders_of(sizes, seed)
    coords = F.array(*Walk.of(sizes).columns(F.col("id"), orders, shifts))
    return _numbered(spark.range(_count(sizes, count)).select((F.col("id") + 1).alias("query_idx"), coords.alias("coords")), sizes)


def greedy(sizes: list[int], count: int, seed: int, rule: str = "maximin_then_sum", start: list[int] | None = None, regular: bool = False) -> list[list[int]]:
    """Exact greedy covering plan: each pick is a farthest untried combination, ties by a seeded hash.

    ``rule``: maximin (largest least distance to a chosen one), maxsum (largest sum of distances), or the
    first with the second as tie-breaker. ``start`` is a combination already asked (the default): it is never
    picked and counts for distances. ``regular`` breaks ties by position instead.
    """
    n = space_size(sizes)
    if n > EXACT_LIMIT:
        raise ValueError(f"{n} combinations: use the randomised diagonal beyond {EXACT_LIMIT}")
    cells = np.stack(np.unravel_index(np.arange(n), sizes), axis=1).astype(np.int64) if sizes else np.zeros((1, 0), np.int64)
    free, least = np.ones(n, bool), np.full(n, len(sizes) + 1)
    margins = [np.zeros(s, np.int64) for s in sizes]
    chosen = 0

    def take(i: int) -> None:
        nonlocal chosen, least
        free[i] = False
        least = np.minimum(least, (cells != cells[i]).sum(axis=1))
        for j in range(len(sizes)):
            margins[j][cells[i, j]] += 1
        chosen += 1

    if start is not None:
        take(int(np.ravel_multi_index(start, sizes)))
    out = []
    for step in range(min(count, int(free.sum()))):
        total = sum((chosen - margins[j][cells[:, j]] for j in range(len(sizes))), np.zeros(n, np.int64))
        score = {"maximin": least * (10**9), "maxsum": total, "maximin_then_sum": least * (10**9) + total}[rule]
        best = np.flatnonzero(free & (score == score[free].max()))
        pick = int(best[0]) if regular else min(best.tolist(), key=lambda i: hashlib.md5(f"{seed}:{step}:{','.join(map(str, cells[i].tolist()))}".encode()).hexdigest())
        take(pick)
        out.append(cells[pick].tolist())
    return out


def plan_stochastic(spark: SparkSession, forms: DataFrame, seed: int = 7, rule: str = "maximin_then_sum") -> DataFrame:
    """Exact stochastic covering plans of many forms at once, one per row of (form_id, sizes, count).

    The greedy search is sequential in itself; forms are searched in parallel, each within ``EXACT_LIMIT``.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for r in batch.itertuples():
                sizes = [int(s) for s in r.sizes]
                picks = greedy(sizes, int(r.count_), seed, rule)
                c = batch_size(sizes)
                yield pd.DataFrame({"form_id": r.form_id, "query_idx": range(1, len(picks) + 1), "cycle": [-(-i // c) for i in range(1, len(picks) + 1)], "coords": picks})

    rows = forms.select("form_id", "sizes", F.col("count").alias("count_"))
    return rows.mapInPandas(run, "form_id long, query_idx long, cycle int, coords array<int>")


def without_default(plan: DataFrame, coords: list[int], sizes: list[int]) -> DataFrame:
    """The plan without the default's combination (already asked), later queries moving up by one."""
    same = F.col("coords") == F.array(*[F.lit(c) for c in coords])
    place = plan.filter(same).select(F.col("query_idx").alias("_at"))
    rest = plan.filter(~same).join(F.broadcast(place), F.col("query_idx") > F.col("_at"), "left")
    moved = rest.withColumn("query_idx", F.col("query_idx") - F.when(F.col("_at").isNull(), 0).otherwise(1))
    return _numbered(moved.select("query_idx", "coords"), sizes)


def next_batch(candidates: DataFrame, issued: DataFrame, batch: int) -> DataFrame:
    """The first ``batch`` rows of a plan whose combinations haven't been issued."""
    return candidates.join(issued.select("coords").distinct(), "coords", "left_anti").orderBy("query_idx").limit(batch)


def plan_directed(spark: SparkSession, sizes: list[int], lifts: DataFrame, issued: DataFrame, count: int, seed: int = 7, explore: float = 0.2) -> DataFrame:
    """Productivity-directed batch: untried combinations by the sum of their choices' lifts.

    ``lifts``: (factor_idx, choice, lift), one row per choice (bounded by the form), so it becomes literal
    arrays. A share ``explore`` of the batch comes from the randomised diagonal, so that no choice starves.
    """
    table = {(r["factor_idx"], r["choice"]): float(r["lift"] or 0.0) for r in lifts.collect()}
    explored = min(count, int(-(-count * explore // 1)))
    untried = plan_diagonal_random(spark, sizes, None, seed).join(issued.select("coords").distinct(), "coords", "left_anti")
    spread = untried.orderBy("query_idx").limit(explored)
    lift = lambda j: F.element_at(F.array(*[F.lit(table.get((j, v), 0.0)) for v in range(sizes[j])]), F.col("coords")[j] + 1)
    score = sum((lift(j) for j in range(len(sizes))), F.lit(0.0))
    best = untried.join(spread.select("coords"), "coords", "left_anti").withColumn("score", score)
    tie = F.md5(F.concat(F.lit(f"{seed}:"), F.concat_ws(",", F.col("coords").cast("array<string>"))))
    best = best.orderBy(F.desc("score"), tie).limit(count - explored)
    return best.select("coords", "score", F.lit("directed").alias("kind")).unionByName(spread.select("coords", F.lit(None).cast("double").alias("score"), F.lit("spread").alias("kind")))


def set_distances(candidates: DataFrame, chosen: DataFrame) -> DataFrame:
    """Least and summed distance of every candidate to a chosen set.

    The sum comes from the set's margins (uses of each choice, at most one row a choice), the least distance from the
    set itself, a batch of picks: each travels as one row with one array, not as literals in the plan.
    """
    uses = chosen.select(F.posexplode("coords").alias("j", "v")).groupBy("j", "v").agg(F.count(F.lit(1)).alias("n"))
    margins = uses.agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws(":", "j", "v"), "n"))).alias("_uses"))
    picks = chosen.agg(F.collect_list("coords").alias("_set"))
    both = candidates.crossJoin(F.broadcast(picks)).crossJoin(F.broadcast(margins))
    far = lambda c: F.aggregate(F.zip_with(F.col("coords"), c, lambda a, b: (a != b).cast("int")), F.lit(0), lambda a, x: a + x)
    same = F.aggregate(F.transform("coords", lambda v, j: F.coalesce(F.element_at("_uses", F.concat_ws(":", j, v)), F.lit(0))), F.lit(0).cast("long"), lambda a, x: a + x)
    least = F.array_min(F.transform("_set", far))
    return both.withColumn("min_distance", least).withColumn("sum_distance", (F.size("_set") * F.size("coords") - same).cast("int")).drop("_set", "_uses")


def plan_covering(spark: SparkSession, sizes: list[int], count: int | None = None, seed: int = 7, limit: int = EXACT_LIMIT) -> DataFrame:
    """The stochastic covering plan of one form as a crawl's plan.

    Exact farthest picks up to ``limit`` combinations. Beyond, finding a farthest combination is a hard search in itself
    (the farthest-string problem), so the randomised diagonal stands in: for two factors its first picks are
    farthest ones too, for more it keeps the margins even but not always the least distance.
    """
    if space_size(sizes) > limit:
        return plan_diagonal_random(spark, sizes, count, seed)
    form = spark.createDataFrame([(0, sizes, _count(sizes, count))], "form_id long, sizes array<int>, count int")
    return plan_stochastic(spark, form, seed).drop("form_id")
