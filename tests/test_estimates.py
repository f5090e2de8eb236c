"""Newness rules, estimates and stopping against a sequential loop and worked values."""

import random
import statistics

import pytest
from pyspark.sql import functions as F

from formharvest.operators import analysis, estimate, stopping
from formharvest.operators.stopping import StopPolicy


def frame(spark, us, batch, returned=None):
    rows = [(1, i, -(-i // batch), u, (returned or us)[i - 1]) for i, u in enumerate(us, 1)]
    return spark.createDataFrame(rows, "form_id long, query_idx long, cycle int, u long, returned long")


def loop(us, n, batch):
    out, flags, ps = [], [], []
    for i, u in enumerate(us, 1):
        before = us[max(0, i - 1 - batch) : i - 1]
        m = min(before) if before else 0
        new = u >= 1000 or u > m
        flags.append(new)
        p = sum(flags) / i
        ps.append(p)
        last = ps[-2 * batch :]
        sigma = statistics.stdev(last) if len(last) > 1 else 0.0
        o = sum(us[:i])
        d = o * (1 + (n - i) / i * p)
        run = next((k for k, f in enumerate(reversed(flags)) if f), len(flags))
        out.append((i, m, new, o, p, sum(flags[-2 * batch :]) / len(flags[-2 * batch :]), sigma, d, o * (1 + (n - i) / i * (p + 1.645 * sigma)), o / d if o else float(i >= n), run))
    return out


def test_order_rule_worked(spark):
    us = [1200, 40, 0, 10, 0, 0, 5]
    t = estimate.trajectory(frame(spark, us, 3), 7, 3).orderBy("query_idx").collect()
    assert [r["is_new"] for r in t] == [True, False, False, True, False, False, True]


def test_equation_values():
    o, n, i, p = 1000, 28, 7, 3 / 7
    assert o * (1 + (n - i) / i * p) == pytest.approx(2285.714286, abs=1e-6)
    assert o * (1 + (n - i) / i * (p + 1.645 * 0.1)) == pytest.approx(2779.214286, abs=1e-6)
    assert estimate.z_of(0.95) == 1.645 and estimate.z_of(0.99) == pytest.approx(2.3263, abs=1e-4)


@pytest.mark.parametrize("seed", range(4))
def test_trajectory_equals_the_sequential_process(spark, seed):
    rng = random.Random(seed)
    us = [rng.choice([0, 0, 0, rng.randint(1, 400), rng.randint(900, 1500)]) for _ in range(40)]
    got = estimate.trajectory(frame(spark, us, 5), 40, 5).orderBy("query_idx").select("query_idx", "m", "is_new", "o", "p", "p_win", "sigma", "d", "d_limit", "ratio", "empty_run").collect()
    for row, want in zip(got, loop(us, 40, 5), strict=True):
        assert tuple(row) == pytest.approx(want, rel=1e-9, abs=1e-9)


def test_invariants(spark):
    us = [500, 0, 200, 0, 0, 300, 0, 0, 0, 100, 0, 0]
    t = estimate.trajectory(frame(spark, us, 4), 12, 4).orderBy("query_idx").collect()
    assert all(a["o"] <= b["o"] for a, b in zip(t, t[1:])) and t[-1]["o"] == sum(us)
    assert t[-1]["d"] == t[-1]["o"] and t[-1]["ratio"] == 1
    assert all(r["d"] >= r["o"] and r["d_limit"] >= r["d"] and 0 <= r["p"] <= 1 and r["ratio"] <= 1 for r in t)


def test_empty_source(spark):
    t = estimate.trajectory(frame(spark, [0] * 6, 3), 6, 3).orderBy("query_idx").collect()
    assert [r["ratio"] for r in t] == [0, 0, 0, 0, 0, 1] and [r["empty_run"] for r in t] == [1, 2, 3, 4, 5, 6]


def test_options(spark):
    us = [300, 0, 0, 300]
    base = frame(spark, us, 2)
    per_success = estimate.trajectory(base, 8, 2, yield_basis="per_success").filter("query_idx = 4").head()
    assert per_success["d"] == pytest.approx(600 * (1 + 4 / 2 * 0.5))
    counted = estimate.trajectory(base, 8, 2, count_default=True, default_bytes=100).filter("query_idx = 1").head()
    assert counted["o"] == 400 and counted["p"] == 1.0
    clipped = estimate.trajectory(base, 8, 2, clip=True).filter("query_idx = 1").head()
    assert clipped["d_limit"] == pytest.approx(300 * 8)
    pop = estimate.trajectory(base, 8, 2, ddof=0).filter("query_idx = 2").head()
    assert pop["sigma"] == pytest.approx(statistics.pstdev([1, 0.5]))


@pytest.mark.parametrize("rule", sorted(estimate.RULES))
def test_blocks_change_nothing(spark, rule):
    rng = random.Random(len(rule))
    us = [rng.choice([0, 0, 0, 0, rng.randint(1, 400), rng.randint(900, 1500)]) for _ in range(90)] + [0] * 40
    base = frame(spark, us, 5, [u + rng.randint(0, 50) for u in us]).unionByName(frame(spark, us[::-1], 5).withColumn("form_id", F.lit(2).cast("long")))
    options = {"rule": rule, "count_default": rule == "size", "default_bytes": 70}
    whole, cut = (estimate.trajectory(base, 130, 5, block=b, **options).orderBy("form_id", "query_idx") for b in (1000, 13))
    assert whole.columns == cut.columns
    for a, b in zip(whole.collect(), cut.collect(), strict=True):
        assert tuple(a) == pytest.approx(tuple(b), rel=1e-12, abs=1e-12)


def test_two_level_sums(spark):
    rng = random.Random(3)
    base = frame(spark, [rng.randint(0, 9) for _ in range(50)], 7)
    one = {r["query_idx"]: r["o"] for r in estimate.trajectory(base, 50, 7).collect()}
    two = {r["query_idx"]: r["o"] for r in estimate.running_sum_two_level(base, "u", "o").collect()}
    assert one == two


def test_resources(spark):
    rows = [(1, i, 1000, 10) for i in range(1, 8)]
    q = spark.createDataFrame(rows, "form_id long, query_idx long, html_bytes long, elapsed_ms long")
    r = estimate.preflight(q, 28, 7).head()
    assert (r["space_bytes"], r["remaining_ms"]) == (28000, 210)


def test_default_decision_and_confidence(spark):
    quiet, loud = (estimate.trajectory(frame(spark, us, 3), 9, 3) for us in ([0, 0, 0, 50], [0, 70, 0]))
    assert estimate.default_is_complete(quiet, 3).head()["complete"] and not estimate.default_is_complete(loud, 3).head()["complete"]
    assert estimate.default_confidence(quiet, 3).head()["upper"] == pytest.approx(1 - 0.05 ** (1 / 3))
    assert estimate.default_confidence(loud, 3).head()["upper"] is None
    assert estimate.samples_for(0.95, 0.05) == 59


def test_stops(spark):
    us = [900, 0, 0, 0, 200, 0, 0, 0, 0, 0, 0, 0]
    t = estimate.trajectory(frame(spark, us, 4), 12, 4)
    stop = lambda **k: tuple(stopping.first_stop(t, 12, 4, StopPolicy(**k)).select("stop_idx", "reason").head())
    assert stop() == (12, "exhausted")
    assert stop(max_queries=5) == (8, "queries")
    assert stop(max_queries=5, check="query") == (5, "queries")
    assert stop(max_bytes=1100, check="query") == (5, "bytes")
    assert stop(max_empty_run=3, check="query") == (4, "empty_run")
    assert stop(user_stop=2, check="query") == (2, "user")
    shares = [stop(share=x)[0] for x in (0.1, 0.5, 0.8, 0.9, 1.0)]
    assert shares == sorted(shares)
    grid = spark.createDataFrame([("a", 0.5, None, None, None), ("b", None, 5, None, None), ("c", None, None, None, None)], "policy string, share double, max_queries long, max_bytes long, max_empty_run long")
    got = {r["policy"]: r["stop_idx"] for r in stopping.stop_grid(t, 12, 4, grid).collect()}
    assert got == {"a": stop(share=0.5)[0], "b": 8, "c": 12}


def test_outcomes_and_reports(spark):
    http = spark.createDataFrame([(1, 1, 200, 900), (1, 2, 500, 10), (1, 3, 200, 99_000)], "form_id long, query_idx long, status int, elapsed_ms long")
    r = analysis.failure_report(http).head()
    assert (r["failures"], r["first_query"], r["first_reason"]) == (2, 2, "http 500")
    o = analysis.outcome(F.col("s"), F.col("e"), F.col("r"), F.col("c"), F.col("x"))
    rows = spark.createDataFrame([(500, 1, 1, False, False), (200, 1, 0, False, True), (200, 1, 0, False, False), (200, 1, 5, True, False), (200, 1, 5, False, False), (200, 1, 5, None, False)], "s int, e long, r long, c boolean, x boolean")
    assert [x[0] for x in rows.select(o).collect()] == ["failure", "missing_field", "no_records", "default_all", "default_partial", "records"]
    d = analysis.decision_report(spark.createDataFrame([(True, True), (True, False), (False, True), (False, False)], "complete boolean, truly_complete boolean")).head()
    assert tuple(d) == (4, 2, 2, 1, 1)


def test_productivity_and_interaction(spark):
    rows = [(i, 1, [a, b], 10 * a + (100 if (a, b) == (1, 1) else 0)) for i, (a, b) in enumerate([(0, 0), (0, 1), (1, 0), (1, 1)])]
    t = spark.createDataFrame(rows, "query_idx long, cycle int, coords array<int>, u long")
    lift = {(r["factor_idx"], r["choice"]): r["lift"] for r in analysis.productivity(t).collect()}
    assert lift[(0, 1)] == pytest.approx(60 / 30) and lift[(0, 0)] == 0
    cell = {(r["choice_a"], r["choice_b"]): r["interaction"] for r in analysis.pair_productivity(t).collect()}
    assert cell[(1, 1)] == pytest.approx(110 - 60 - 55 + 30)
