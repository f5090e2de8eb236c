"""Worked examples and invariants of search spaces and plans."""

import itertools

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from formharvest.plans import samples, space
from formharvest.plans.space import Walk

SIZES = [[7, 4], [2, 2, 2], [6, 4], [4, 6, 3], [15, 3], [23, 8], [50, 25], [25, 5, 3], [59, 36]]


def test_worked_sizes():
    assert (space.space_size([7, 4]), space.batch_size([7, 4])) == (28, 7)
    assert (space.space_size([2] * 16), space.batch_size([2] * 16)) == (65536, 16)
    assert space.batch_size([2] * 29) == 29  # a float logarithm would say 30
    assert (space.space_size([8, 23]), space.batch_size([8, 23]), -(-184 // 23)) == (184, 23, 8)
    assert (space.space_size([59, 36]), -(-2124 // space.batch_size([59, 36]))) == (2124, 36)
    assert (space.space_size([]), space.batch_size([])) == (1, 1)


def test_regular_sequence():
    walk = Walk.of([7, 4])
    assert [tuple(walk.at(k)) for k in range(8)] == [(0, 0), (1, 1), (2, 2), (3, 3), (4, 0), (5, 1), (6, 2), (0, 3)]
    assert samples.greedy([7, 4], 8, 0, regular=True) == [list(walk.at(k)) for k in range(8)]
    assert samples.greedy([7, 4], 8, 0, "maxsum", regular=True) == [list(walk.at(k)) for k in range(8)]


@pytest.mark.parametrize("sizes", SIZES)
def test_walk_is_a_bijection_with_even_margins(sizes):
    walk, n = Walk.of(sizes), space.space_size(sizes)
    orders, shifts = samples.orders_of(sizes, 5)
    for args in ((), (orders, shifts)):
        seen, margins = set(), [[0] * s for s in sizes]
        for k in range(n):
            coords = walk.at(k, *args)
            seen.add(tuple(coords))
            for j, v in enumerate(coords):
                margins[j][v] += 1
            assert all(max(m) - min(m) <= 1 for m in margins)
        assert len(seen) == n


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 5), min_size=1, max_size=3), st.integers(0, 99))
def test_every_greedy_pick_is_a_farthest_one(sizes, seed):
    picks = samples.greedy(sizes, 12, seed)
    cells = list(itertools.product(*map(range, sizes)))
    far = lambda a, b: sum(x != y for x, y in zip(a, b))
    for i, pick in enumerate(picks[1:], 1):
        before = picks[:i]
        score = lambda c: (min(far(c, b) for b in before), sum(far(c, b) for b in before))
        assert score(pick) == max(score(c) for c in cells if list(c) not in before)
    assert len({tuple(p) for p in picks}) == len(picks) == min(12, len(cells))


def test_greedy_with_the_default_as_seed():
    picks = samples.greedy([7, 4], 27, 1, start=[0, 0])
    assert [0, 0] not in picks and len(picks) == 27 and picks[0][0] and picks[0][1]
    with pytest.raises(ValueError):
        samples.greedy([200, 200], 1, 0)


def test_frames_agree_with_the_walk(spark):
    orders, shifts = samples.orders_of([6, 4], 7)
    walk = Walk.of([6, 4])
    rows = samples.plan_diagonal_random(spark, [6, 4]).orderBy("query_idx").collect()
    assert [r["coords"] for r in rows] == [walk.at(k, orders, shifts) for k in range(24)]
    assert [r["cycle"] for r in rows] == [1 + k // 6 for k in range(24)]
    listed = samples.plan_exhaustive(spark, [3]).collect()
    assert sorted(r["coords"][0] for r in listed) == [0, 1, 2]


def test_random_plan_may_leave_gaps_and_covering_plans_do_not(spark):
    from formharvest.operators.analysis import coverage

    gaps = {name: [r["gap"] for r in coverage(p, [7, 4]).collect()] for name, p in (("regular", samples.plan_regular(spark, [7, 4], 7)), ("random", samples.plan_random(spark, [7, 4], 7, 3)))}
    assert max(gaps["regular"]) <= 1 <= max(gaps["random"])


def test_stochastic_plan_frame(spark):
    forms = spark.createDataFrame([(1, [7, 4], 7), (2, [3, 3, 3], 9)], "form_id long, sizes array<int>, count int")
    rows = samples.plan_stochastic(spark, forms).orderBy("form_id", "query_idx").collect()
    first = [r["coords"] for r in rows if r["form_id"] == 1]
    assert len(first) == 7 and len({c[0] for c in first}) == 7 and {c[1] for c in first} == {0, 1, 2, 3}
    uses = [sum(c[1] == b for c in first) for b in range(4)]
    assert max(uses) - min(uses) <= 1


def test_directed_batch_prefers_productive_choices_and_explores(spark):
    lifts = spark.createDataFrame([(0, 2, 9.0), (1, 1, 5.0)], "factor_idx int, choice int, lift double")
    issued = samples.plan_diagonal_random(spark, [7, 4], 14)
    picks = samples.plan_directed(spark, [7, 4], lifts, issued, 10).collect()
    kinds = [r["kind"] for r in picks]
    assert kinds.count("spread") == 2 and kinds.count("directed") == 8
    untried = {tuple(r["coords"]) for r in samples.plan_exhaustive(spark, [7, 4]).collect()} - {tuple(r["coords"]) for r in issued.collect()}
    assert {tuple(r["coords"]) for r in picks} <= untried and len({tuple(r["coords"]) for r in picks}) == 10
