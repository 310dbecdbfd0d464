"""Worked examples, identities and golden optima."""

import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tradeoff_ranges.model import Bounds
from tradeoff_ranges.operators import baselines as bl
from tradeoff_ranges.operators import dp
from tradeoff_ranges.operators import staircase as sc

EMPTY = np.zeros(0, np.int64)


def pts(points):
    a = np.array(points, np.int64).reshape(-1, 2)
    return sc.merge(a[:, 0], a[:, 1], EMPTY, EMPTY)


def make(grids, bounds):
    fronts = [pts(g) for g in grids]
    pos = np.concatenate([np.full(len(f[0]), k + 1) for k, f in enumerate(fronts)])
    return sc.of_rows(pos, np.concatenate([f[0] for f in fronts]), np.concatenate([f[1] for f in fronts]), len(grids), bounds)


def matrix(f):
    L = np.zeros((f.n, f.n), np.int64)
    for i in range(f.n):
        L[: i + 1, i] = sc.column_by_merging(f, i)[0]
    return L


def raster(points, b):
    return {(x, y) for x in range(b.x) for y in range(b.y) if any(p[0] <= x and p[1] <= y for p in points)}


grid = st.lists(st.tuples(st.integers(0, 7), st.integers(0, 7)), min_size=1, max_size=6)
SPACE = Bounds(8, 8)


@settings(max_examples=60, deadline=None)
@given(grid, grid)
def test_cover_merge_and_distance_equal_the_raster(a, b):
    fa, fb = pts(a), pts(b)
    ra, rb = raster(a, SPACE), raster(b, SPACE)
    assert sc.cover(*fa, SPACE) == len(ra)
    assert sc.cover(*sc.merge(*fa, *fb), SPACE) == len(ra | rb)
    assert sc.distance(*fa, *fb, SPACE) == sc.distance_sweep(*fa, *fb, SPACE) == len(ra ^ rb)


@settings(max_examples=40, deadline=None)
@given(grid, grid, grid)
def test_merging_is_associative_commutative_idempotent(a, b, c):
    m = lambda p, q: sc.merge(*p, *q)
    same = lambda p, q: all((u == v).all() and len(u) == len(v) for u, v in zip(p, q, strict=True))
    a, b, c = pts(a), pts(b), pts(c)
    assert same(m(m(a, b), c), m(a, m(b, c))) and same(m(a, b), m(b, a)) and same(m(a, a), a)


@settings(max_examples=40, deadline=None)
@given(st.lists(grid, min_size=2, max_size=7), st.data())
def test_all_programs_find_the_optimum(grids, data):
    f = make(grids, SPACE)
    L = matrix(f)
    for j, i in itertools.combinations_with_replacement(range(f.n), 2):
        assert L[j, i] == sc.loss_from_scratch(f, j, i)
        for s in range(j, i):
            assert L[j, s] + L[s + 1, i] <= L[j, i]
    xs = np.unique(f.x)
    for i in range(f.n):
        assert (sc.column_by_heights(sc.heights(f, xs), np.diff(np.append(xs, SPACE.x)), f, i) == L[: i + 1, i]).all()
        assert (sc.column_by_merging(f, i, "shift")[0] == L[: i + 1, i]).all()
    b = data.draw(st.integers(1, f.n))
    want = dp.brute_force(L, b)
    for prune in (None, "seed", "floor"):
        s = dp.optimal_ranges(L, b, prune=prune)
        assert (s.total(), s.cuts()) == want


def test_pruning_on_longer_sequences():
    r = random.Random(3)
    for _ in range(5):
        f = make([[(r.randint(0, 29), r.randint(0, 29)) for _ in range(5)] for _ in range(40)], Bounds(30, 30))
        L = matrix(f)
        full = dp.optimal_ranges(L, 8)
        for prune in ("seed", "floor"):
            s = dp.optimal_ranges(L, 8, prune=prune)
            assert (s.total(), s.cuts()) == (full.total(), full.cuts()) and s.visited <= full.visited


def test_table_of_flights_and_ties():
    x, y = pts([(600, 36210), (600, 39857)])
    assert list(zip(x, y)) == [(600, 36210)]
    x, y = sc.merge(*pts([(1, 5)]), *pts([(1, 3)]))
    assert list(zip(x, y)) == [(1, 3)]


@pytest.mark.parametrize("bounds, want", [((5, 5), 8), ((9, 5), 16)])
def test_distance_depends_on_the_bounds(bounds, want):
    assert sc.distance(*pts([(1, 3)]), *pts([(2, 1)]), Bounds(*bounds)) == want


def test_week_and_weekend():
    good, bad = [(2, 6), (5, 3)], [(6, 9), (9, 7)]
    f = make([good, good, good, bad, bad, good, good], Bounds(12, 12))
    s = dp.optimal_ranges(matrix(f), 3)
    assert s.cuts() == [3, 5, 7] and s.total() == 0


def test_edges_and_mean_loss():
    f = make([[(4, 1)], [(3, 1), (7, 0)], [(0, 11), (6, 9), (7, 4), (11, 3)]], Bounds(12, 12))
    L = matrix(f)
    assert dp.optimal_ranges(L, 3).total() == 0
    with pytest.raises(ValueError):
        dp.optimal_ranges(L, 4)
    assert dp.optimal_ranges(L, 4, exact=False).total() == 0
    M = dp.mean_matrix(L)
    assert round(M[0, 2], 2) == 26.33 and M[0, 0] + M[1, 2] == 30.0
    with pytest.raises(ValueError):
        dp.optimal_ranges(M, 2, prune="seed", loss="mean")


def test_layers_are_reused():
    f = make([[(k % 5, (3 * k) % 7)] for k in range(12)], SPACE)
    L = matrix(f)
    few = dp.optimal_ranges(L, 3)
    more = dp.optimal_ranges(L, 6, state=few)
    assert more.total() == dp.optimal_ranges(L, 6).total() and few.cuts() == more.cuts(3)


def test_uniform_parts():
    assert bl.uniform_cuts(10, 3) == [3, 6, 9, 10]
    assert bl.uniform_cuts(9, 3) == [3, 6, 9]
    assert bl.uniform_cuts(7, 3, literal=True) == [2, 4, 6, 7]


GOLDEN = [("sf0.001", 5, 136347075507, [61, 69, 72, 75, 79]), ("sf0.01", 5, 18008706914, [68, 69, 74, 75, 79])]


@pytest.mark.parametrize("sf, b, loss, cuts", GOLDEN)
def test_golden_optima(spark, sf, b, loss, cuts):
    from tradeoff_ranges.operators import candidates as ca
    from tradeoff_ranges.plans import catalog

    c = catalog.months(spark, f"/root/testdata/{sf}")
    L = c.matrix()
    s = dp.optimal_ranges(L, b, prune="floor")
    assert (s.total(), s.cuts()) == (loss, cuts)
    # candidates that hold the optimum give it; more candidates never lose more
    assert ca.approx_ranges(c.frontiers, c.bounds, b, n=c.n, cuts=cuts).total() == loss
    totals = [ca.approx_ranges(c.frontiers, c.bounds, b, m, c.n, mode="matrix", L=L).total() for m in (10, 20, 40, c.n)]
    assert totals == sorted(totals, reverse=True) and totals[-1] == loss


def test_heuristic_by_segments_golden(spark):
    from tradeoff_ranges.operators import candidates as ca
    from tradeoff_ranges.plans import catalog

    c = catalog.months(spark, "/root/testdata/sf0.01")
    s = ca.approx_ranges(c.frontiers, c.bounds, 20, 55, c.n)
    assert s.total() == 11615320455
