"""Sequential stopping rules over a trajectory, alone, combined, and as a grid of scenarios on one crawl."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Order of the reasons when several rules fire at one query.
REASONS = ("share", "empty_run", "queries", "bytes", "storage", "time", "user", "exhausted")


@dataclass(frozen=True)
class StopPolicy:
    """Thresholds; None: not used. ``check``: rules are tested at the end of a cycle or after each query."""

    name: str = "default"
    share: float | None = None
    max_queries: int | None = None
    max_bytes: int | None = None
    max_storage: int | None = None
    max_ms: int | None = None
    max_empty_run: int | None = None
    user_stop: int | None = None
    basis: str = "ratio"  # ratio, ratio_limit or ratio_win
    check: str = "cycle"

    def conditions(self) -> list[tuple[str, Column]]:
        """(reason, condition) of the rules in use."""
        rules = []
        if self.share is not None:
            rules.append(("share", F.col(self.basis) >= self.share))
        if self.max_empty_run is not None:
            rules.append(("empty_run", F.col("empty_run") >= self.max_empty_run))
        if self.max_queries is not None:
            rules.append(("queries", F.col("query_idx") >= self.max_queries))
        if self.max_bytes is not None:
            rules.append(("bytes", F.col("o") >= self.max_bytes))
        if self.max_storage is not None:
            rules.append(("storage", F.col("stored") >= self.max_storage))
        if self.max_ms is not None:
            rules.append(("time", F.col("spent_ms") >= self.max_ms))
        if self.user_stop is not None:
            rules.append(("user", F.col("query_idx") >= self.user_stop))
        return rules


def checkpoints(t: DataFrame, n: int, batch: int, check: str = "cycle") -> DataFrame:
    """The rows at which rules are tested."""
    return t if check == "query" else t.filter((F.col("query_idx") % batch == 0) | (F.col("query_idx") == n))


def first_stop(t: DataFrame, n: int, batch: int, policy: StopPolicy) -> DataFrame:
    """(form_id, policy, stop_idx, stop_cycle, reason, saved, saved_share): the first rule to fire wins."""
    rules = [*policy.conditions(), ("exhausted", F.col("query_idx") >= n)]
    reason = F.coalesce(*[F.when(condition, F.lit(name)) for name, condition in rules])
    hit = checkpoints(t, n, batch, policy.check).withColumn("reason", reason).filter(F.col("reason").isNotNull())
    first = hit.groupBy("form_id").agg(F.min(F.struct("query_idx", "cycle", "reason")).alias("s"))
    return first.select(
        "form_id", F.lit(policy.name).alias("policy"), F.col("s.query_idx").alias("stop_idx"), F.col("s.cycle").alias("stop_cycle"), F.col("s.reason").alias("reason"),
        (F.lit(n) - F.col("s.query_idx")).cast("long").alias("saved"), ((F.lit(n) - F.col("s.query_idx")) / F.lit(n)).alias("saved_share"),
    )


def stop_grid(t: DataFrame, n: int, batch: int, policies: DataFrame) -> DataFrame:
    """First stop of every policy over one trajectory.

    ``policies``: (policy, share, max_queries, max_bytes, max_empty_run), nulls for unused rules. The list of
    scenarios is small and is broadcast: a range join of checkpoints with thresholds, then a minimum.
    """
    at = checkpoints(t, n, batch)
    fires = (
        (F.col("ratio") >= F.col("share")) | (F.col("query_idx") >= F.col("max_queries")) | (F.col("o") >= F.col("max_bytes")) | (F.col("empty_run") >= F.col("max_empty_run")) | (F.col("query_idx") >= n)
    )
    joined = at.join(F.broadcast(policies), F.coalesce(fires, F.col("query_idx") >= n))
    first = joined.groupBy("form_id", "policy").agg(F.min(F.struct("query_idx", "cycle", "o", "p")).alias("s"))
    return first.select("form_id", "policy", F.col("s.query_idx").alias("stop_idx"), F.col("s.cycle").alias("stop_cycle"), F.col("s.o").alias("bytes"), F.col("s.p").alias("next_chance"))


def crossings(t: DataFrame, n: int, batch: int, levels: tuple[float, ...] = (0.8, 0.9, 0.95, 0.99, 1.0), basis: str = "ratio") -> DataFrame:
    """First cycle end at which the completeness ratio reaches each level."""
    wanted = t.sparkSession.createDataFrame([(x,) for x in levels], "level double")
    hit = checkpoints(t, n, batch).join(F.broadcast(wanted), F.col(basis) >= F.col("level") - 1e-12)
    first = hit.groupBy("form_id", "level").agg(F.min(F.struct("query_idx", "cycle", "p")).alias("s"))
    return first.select("form_id", "level", F.col("s.query_idx").alias("query_idx"), F.col("s.cycle").alias("cycle"), F.col("s.p").alias("p"))
