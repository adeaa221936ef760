import math

import numpy as np
import pytest
from helpers import NINE, arrays
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_cuts.operators.baselines import brute_force, dp_arrays, sizes_by_definition, solve_points_bisect
from minimax_cuts.operators.measures import COST_METHODS, IoMeter, balance, cost_model, replication, sort_io
from minimax_cuts.plans.kernel import Arrays, cuts_needed, lanes, place
from minimax_cuts.plans.queryable import QueryableCuts
from minimax_cuts.plans.search import max_lanes, probe_lanes, range_bound, shrink_range, snap_cuts, solve_coarse, solve_lanes, solve_leap, spread

interval = st.tuples(st.integers(-8, 8), st.one_of(st.none(), st.integers(0, 6))).map(lambda x: (x[0], None if x[1] is None else x[0] + x[1]))
sets = st.lists(interval, min_size=1, max_size=9)


def best(intervals, k):
    return min(brute_force(intervals, k), len(intervals))


@settings(max_examples=400, deadline=None)
@given(sets, st.integers(0, 5))
def test_every_method_finds_the_optimum(intervals, k):
    index, want = arrays(intervals), best(intervals, k)
    a = solve_leap(index, k)
    assert a.cost == want and a.n_cuts <= k
    assert a.sizes == sizes_by_definition(intervals, a.cuts) and max(a.sizes) == want
    assert solve_leap(index, k, bound="wide").cost == want
    for h in (1, 2, 5):
        b = solve_lanes(index, k, h)
        assert (b.cost, b.cuts) == (a.cost, a.cuts)
        assert solve_lanes(index, k, h, bound="wide").cost == want
    assert dp_arrays(index, k) == want
    low, high = range_bound(index, k)
    assert low <= want <= high
    assert place(index, k, want).feasible and (want == 0 or not place(index, k, want - 1).feasible)


@settings(max_examples=200, deadline=None)
@given(sets, st.integers(0, 4))
def test_targets_are_monotone_and_lanes_agree(intervals, k):
    index = arrays(intervals)
    ts = np.arange(0, len(intervals) + 2)
    single = np.array([place(index, k, int(t)).feasible for t in ts])
    assert (np.diff(single.astype(int)) >= 0).all()
    assert (lanes(index, k, ts, early_stop=False) == single).all() and (lanes(index, k, ts) == single).all()
    for t in ts:
        m = cuts_needed(index, int(t))
        assert place(index, k, int(t)).feasible == (m is not None and m <= k)
    assert probe_lanes(index, k, [len(intervals) + 1]) == len(intervals) + 1 and (single[0] or probe_lanes(index, k, [0]) is None)


@settings(max_examples=200, deadline=None)
@given(sets, st.lists(st.integers(-20, 20), max_size=5, unique=True))
def test_snapping_and_dropping_never_cost_more(intervals, raw):
    cuts = sorted(x / 2 for x in raw)
    cost = max(sizes_by_definition(intervals, cuts))
    snapped = snap_cuts([math.ceil(c) for c in cuts], arrays(intervals))
    assert max(sizes_by_definition(intervals, snapped)) <= cost
    starts = {s for s, _ in intervals}
    assert set(snapped) <= starts


@settings(max_examples=150, deadline=None)
@given(st.lists(interval, min_size=1, max_size=40), st.integers(0, 6), st.integers(1, 7))
def test_coarse_brackets_the_optimum(intervals, k, width):
    index = arrays(intervals)
    answer, low, high = solve_coarse(index, k, width)
    optimum = solve_leap(index, k).cost
    assert low <= optimum <= high <= answer.cost


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(-9, 9), min_size=1, max_size=40), st.integers(0, 6))
def test_points(values, k):
    points = [(v, v) for v in values]
    index = arrays(points)
    a, b = solve_leap(index, k), solve_points_bisect(np.array(values), k)
    assert index.sigma.max() == 0 and (a.cost, a.cuts) == (b.cost, b.cuts)


def test_nine():
    index = arrays(NINE)
    sigma = {int(v): int(s) for v, s in zip(index.v, index.sigma)}
    assert [sigma[s] for s, _ in NINE] == [0, 1, 2, 1, 0, 0, 0, 1, 0]
    assert [solve_leap(index, k).cost for k in range(6)] == [9, 5, 4, 3, 3, 3]
    assert sizes_by_definition(NINE, [7, 15]) == [3, 4, 3] and sizes_by_definition(NINE, [7, 12]) == [3, 4, 5]
    a = place(index, 3, 3)
    assert a.feasible and a.cuts == [7, 11, 18] and a.sizes == [3, 2, 3, 3] and a.cost == 3
    assert place(index, 2, 3).reason == "tail" and solve_leap(index, 2).cuts == [11, 21] and solve_leap(index, 2).sizes == [4, 4, 1]


def test_reasons_and_edges():
    assert place(arrays([(0, 5)] * 3), 2, 2).reason == "group"
    assert place(arrays([(0, None), (1, None), (2, None)]), 5, 1).reason == "stuck"
    assert not place(arrays(NINE), 0, 8).feasible and place(arrays(NINE), 0, 9).cuts == []
    empty = Arrays(*(np.zeros(0, np.int64) for _ in range(4)))
    assert solve_leap(empty, 3).cost == 0 == solve_lanes(empty, 3).cost
    assert solve_leap(arrays([(4, 4)]), 0).cost == 1
    assert solve_leap(arrays([(4, 4)] * 7), 9).cost == 7 and solve_leap(arrays([(4, 9)] * 7), 9).cost == 7
    chain = arrays([(0, 1), (1, 2), (2, 3)])
    assert chain.sigma.tolist() == [0, 0, 0] and solve_leap(chain, 2).cost == 1
    big = [(-(2**62), 2**62), (2**62, None), (-(2**62), -(2**62))]
    assert solve_leap(arrays(big), 2).cost == best(big, 2)
    assert solve_leap(arrays(NINE), 100).cost == 3


@pytest.mark.parametrize("h", range(1, 11))
def test_shrinking_ends(h):
    for optimum in (1, 2, 77, 5000, 100_000):
        found, rounds = shrink_range(lambda ts, o=optimum: next((int(t) for t in ts if t >= o), None), 1, 100_000, h)
        assert found == optimum and rounds <= 19
    assert spread(3, 3, h).tolist() == [] and spread(3, 4, h).tolist() == [3]


def test_queryable_curve_shares_probes():
    rng = np.random.default_rng(0)
    starts = rng.integers(0, 10_000, 3000)
    index = arrays([(int(s), int(s + d)) for s, d in zip(starts, rng.integers(0, 50, 3000))])
    ks = [1, 2, 4, 8, 16, 32, 64, 128]
    asked = QueryableCuts(index)
    curve = [a.cost for a in asked.curve(ks)]
    assert curve == [solve_leap(index, k).cost for k in ks] and curve == sorted(curve, reverse=True)
    assert asked.probes <= sum(solve_leap(index, k).probes for k in ks)
    assert [a.cost for a in QueryableCuts(index, "lanes").curve(ks)] == curve


def test_measures():
    assert balance([3, 4, 3], 9)["floor"] == 3 and balance([3, 4, 3], 9)["max"] == 4 and replication([3, 4, 3], 9) == 10 / 9
    assert max_lanes(1000, 100, 8) == 100
    with pytest.raises(ValueError):
        max_lanes(100, 50, 8)
    meter = IoMeter(page_bytes=48, row_bytes=24, cached_pages=1)
    for row in (0, 1, 2, 0):
        meter.touch(row)
    assert (meter.reads, meter.accesses, meter.mean_leap) == (3, 4, 4 / 3)
    for method in COST_METHODS:
        assert cost_model(method, 10**6, 40)["answer"] > 0
    assert cost_model("dp", 10**6, 40)["answer"] / cost_model("leap", 10**6, 40)["answer"] > 1e4
    assert sort_io(10**6, 1 << 20) >= 10**6 * 16 / 4096
