"""Functions for SQL users: a plan table function, the distance of two combinations."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="query_idx: bigint, cycle: int, coords: array<int>")
class FormPlan:
    """form_plan(sizes, count, kind, seed): kind is regular, diagonal or stochastic."""

    def eval(self, sizes: list[int], count: int, kind: str, seed: int) -> Iterator[tuple]:
        from formharvest.plans.samples import greedy, orders_of
        from formharvest.plans.space import Walk, batch_size, space_size

        walk, batch = Walk.of(list(sizes)), batch_size(list(sizes))
        count = min(count, space_size(list(sizes)))
        if kind == "stochastic":
            picks = greedy(list(sizes), count, seed)
        else:
            orders, shifts = orders_of(list(sizes), seed) if kind == "diagonal" else (None, None)
            picks = (walk.at(k, orders, shifts) for k in range(count))
        for i, coords in enumerate(picks, 1):
            yield i, -(-i // batch), coords


def register(spark: SparkSession) -> None:
    """Makes form_plan and hamming known to ``spark.sql``."""

    @pandas_udf("int")
    def hamming(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([sum(x != y for x, y in zip(p, q, strict=True)) for p, q in zip(a, b, strict=True)], dtype="int32")

    @pandas_udf("long")
    def longest_empty_run(is_new: pd.Series) -> int:
        """Longest run of false values, in the order of the group's rows."""
        runs = (is_new.cumsum()[~is_new]).value_counts()
        return int(runs.max()) if len(runs) else 0

    spark.udf.register("longest_empty_run", longest_empty_run)
    spark.udtf.register("form_plan", FormPlan)
    spark.udf.register("hamming", hamming)
