"""Connected components of a graph of links, without gathering it anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from formharvest.llm._io import stage


def _state(edges: DataFrame) -> tuple[int, int]:
    r = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).collect()[0]
    return r["n"], int(r["h"] or 0)


def components(links: DataFrame) -> DataFrame:
    """(id, root) of every vertex of ``links(a, b)``; root is the smallest id of its component.

    Alternating large-star and small-star steps (a logarithmic number). Every step is a combined minimum per
    vertex and a join that Spark can split where a vertex is hot; each state is a written table.
    """
    edges = stage(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b").distinct(), "links")
    state = _state(edges)
    n = 2 * state[0]  # the steps make no more rows than this
    while state[0]:
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = stage(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")), "large-star", n)
        large = both.join(least, "a").filter("b > a").select(F.col("m").alias("a"), "b").filter("a < b").distinct()
        large = stage(large, "large-links", n)
        least = stage(large.groupBy("b").agg(F.min("a").alias("m")), "small-star", n)
        joined = large.join(least, "b")
        small = joined.select(F.col("m").alias("a"), F.col("a").alias("b")).filter("a < b").union(least.select(F.col("m").alias("a"), "b")).distinct()
        edges = stage(small, "links", n)
        now = _state(edges)
        if now == state:
            break
        state = now
    roots = edges.select(F.col("b").alias("id"), F.col("a").alias("root"))
    return roots.union(edges.select(F.col("a").alias("id"), F.col("a").alias("root")).distinct())
