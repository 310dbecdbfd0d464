"""States hold what changes from column to column, never the matrix."""

import tracemalloc

import numpy as np
import pytest

from tradeoff_ranges.model import Bounds
from tradeoff_ranges.operators import dp
from tradeoff_ranges.operators import explore as ex
from tradeoff_ranges.operators import loss as lo

from test_scale import plain_matrix, rows_of, sequence


@pytest.mark.parametrize("n, points, drift", [(1, 4, 0), (300, 4, 0), (300, 4, 700), (150, 1, 0)])
def test_layers_of_bands_equal_those_of_the_matrix(spark, n, points, drift):
    f = sequence(n, points, drift=drift)
    want, columns = plain_matrix(f), lo.Columns()
    columns.add(lo.changes(spark, f))
    assert (columns.matrix(f) == want).all()
    lo_, hi = n // 3, n - n // 5
    for b in {1, min(2, n), min(9, n), min(n, 40)}:
        for prune in (None, "seed", "floor", "blocks"):
            s, t = dp.optimal_ranges_bands(lambda first: columns.bands(f, first), n, b, prune=prune), dp.optimal_ranges(want, b)
            assert all((a == c).all() for a, c in zip(s.cost, t.cost, strict=True)) and s.cuts() == t.cuts()
            assert prune or s.visited == t.visited
        more = dp.optimal_ranges_bands(lambda first: columns.bands(f, first), n, n, state=s)
        assert more.total() == 0 and more.cuts(b) == s.cuts()
    part = dp.optimal_ranges_bands(lambda first: columns.bands(f, first, lo_, hi), hi - lo_, 1 + (hi - lo_) // 9)
    assert part.cuts() == dp.optimal_ranges(want[lo_:hi, lo_:hi], 1 + (hi - lo_) // 9).cuts()
    g = lo.local_frontiers(rows_of(spark, f), Bounds(3000, 1500))
    larger, h = columns.rebased(f, Bounds(3000, 1500))
    assert (larger.matrix(h) == plain_matrix(g)).all()


def test_state_of_many_values_holds_no_matrix(spark):
    """Matrix and copies of 3,000 positions took over 140 MB; 10,000 took 1,600."""
    f = sequence(3000, 4, 10_000)
    rows = rows_of(spark, f).cache()
    rows.count()
    tracemalloc.start()
    state = ex.extend_domain(ex.build(rows.where("pos < 3000"), f.bounds, 20), rows)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 50e6
    L = lo.matrix_here(f)
    assert state.solution.cuts() == dp.optimal_ranges(L, 20).cuts() and (state.L == L).all()
