"""Work that grows with the data: columns carried over, prunings, extension, size checks."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tradeoff_ranges.model import Bounds
from tradeoff_ranges.operators import baselines as bl
from tradeoff_ranges.operators import candidates as ca
from tradeoff_ranges.operators import dp
from tradeoff_ranges.operators import explore as ex
from tradeoff_ranges.operators import frontier as fr
from tradeoff_ranges.operators import loss as lo
from tradeoff_ranges.operators import staircase as sc


def sequence(n, points, side=1000, seed=0, drift=0):
    """Frontiers of n random grids; ``drift`` moves them along a wave."""
    rng = np.random.default_rng(seed)
    pos, xs, ys = [], [], []
    for i in range(n):
        wave = int(drift * (1 + np.sin(i / 25)) / 2)
        x, y = sc.merge(np.zeros(0, np.int64), np.zeros(0, np.int64), *(rng.integers(0, side - drift, points) + wave for _ in range(2)))
        pos += [i + 1] * len(x)
        xs += x.tolist()
        ys += y.tolist()
    return sc.of_rows(np.array(pos), np.array(xs), np.array(ys), n, Bounds(side, side))


def plain_matrix(f):
    L = np.zeros((f.n, f.n), np.int64)
    for i in range(f.n):
        x, y = f[i]
        for j in range(i, -1, -1):
            x, y = sc.merge(x, y, *f[j])
            L[j, i] = (i - j + 1) * sc.cover(x, y, f.bounds) - f.own_cover[j : i + 1].sum()
    return L


def plain_layers(L, b):
    cost, prev = [L[0]], [np.zeros(len(L), np.int64)]
    for k in range(2, b + 1):
        c, p = np.full(len(L), dp.INF), np.zeros(len(L), np.int64)
        for i in range(k - 1, len(L)):
            tried = cost[-1][k - 2 : i] + L[k - 1 : i + 1, i]
            at = len(tried) - 1 - int(np.argmin(tried[::-1]))
            c[i], p[i] = tried[at], at + k - 1
        cost.append(c)
        prev.append(p)
    return cost, prev


@pytest.mark.parametrize("points, large, drift", [(1, 96, 0), (6, 96, 0), (6, 0, 0), (40, 96, 700)])
def test_carried_columns_equal_merging_all(monkeypatch, points, large, drift):
    monkeypatch.setattr(sc, "LARGE", large)  # lists or arrays
    f = sequence(70, points, drift=drift)
    want = plain_matrix(f)
    assert (lo.matrix_here(f) == want).all()
    changes = list(sc.changed_covers(f, list(range(70))))
    assert sum(n for *_, n in changes) <= 70 * 69 // 2
    for i in range(70):
        for recursion in ("cover", "shift"):
            for first in (0, i // 2):
                assert (sc.column_by_merging(f, i, recursion, first)[0] == want[first : i + 1, i]).all()


def test_all_kernels_in_tasks(spark):
    f = sequence(40, 5)
    want = plain_matrix(f)
    for how in ({}, {"kernel": "merging"}, {"kernel": "merging", "recursion": "shift"}, {"kernel": "heights"}, {"kernel": "scratch"}, {"parts": 1}, {"parts": 99}):
        assert (lo.as_matrix(lo.loss_columns(spark, f, **how), 40) == want).all()
    some = lo.loss_columns(spark, f, ends=[3, 4, 17, 40]).collect()
    assert {r["i"]: r["loss"] for r in some} == {i: want[:i, i - 1].tolist() for i in (3, 4, 17, 40)}
    assert (lo.matrix(spark, f)[0] == want).all()


def test_far_fewer_merges_at_ten_thousand_positions(spark):
    f = sequence(10_000, 4, 10_000)
    L, merges = lo.matrix(spark, f)
    assert merges < 0.05 * 10_000 * 9_999 / 2
    for i in (0, 5_000, 9_999):
        assert (L[: i + 1, i] == sc.column_by_merging(f, i)[0]).all()


@pytest.mark.parametrize("drift", [0, 700])
@pytest.mark.parametrize("n", [1, 2, 37, 300])
def test_prunings_are_exact_in_every_entry(n, drift):
    L = lo.matrix_here(sequence(n, 4, drift=drift))
    for b in {1, min(2, n), min(9, n), min(n, 40)}:
        cost, prev = plain_layers(L, b)
        for prune in (None, "seed", "floor", "blocks"):
            s = dp.optimal_ranges(L, b, prune=prune)
            assert all((a == c).all() for a, c in zip(s.cost, cost, strict=True)), (b, prune)
            assert all((a[k:] == c[k:]).all() for k, (a, c) in enumerate(zip(s.prev, prev, strict=True))), (b, prune)


def test_pruning_saves_work_where_values_drift():
    L = lo.matrix_here(sequence(1500, 4, drift=700))
    full, blocks, floor = (dp.optimal_ranges(L, 20, prune=p) for p in (None, "blocks", "floor"))
    assert full.cuts() == blocks.cuts() == floor.cuts()
    assert blocks.visited < 0.6 * full.visited and floor.visited < full.visited


def test_layers_over_a_table_use_the_same_prunings(spark):
    f = sequence(150, 4)
    columns = lo.loss_columns(spark, f)
    want = dp.optimal_ranges(lo.matrix_here(f), 6)
    for prune in (None, "floor", "blocks"):
        s = dp.optimal_ranges_layers(columns, 150, 6, prune)
        assert s.cuts() == want.cuts() and s.total() == want.total()


def rows_of(spark, f):
    at = np.repeat(np.arange(1, f.n + 1), np.diff(f.at))
    return spark.createDataFrame([("all", int(p), int(x), int(y)) for p, x, y in zip(at, f.x, f.y, strict=True)], "ds string, pos long, x long, y long")


def test_extension_is_linear_and_states_stay_apart(spark):
    f = sequence(120, 5)
    rows = rows_of(spark, f).cache()
    want = dp.optimal_ranges(plain_matrix(f), 7)
    state = ex.build(rows.where("pos <= 117"), f.bounds, 7)
    one = ex.extend_domain(state, rows.where("pos <= 118"))
    assert one.merges <= 118 and one.columns is state.columns
    whole = ex.extend_domain(ex.extend_domain(one, rows.where("pos <= 119")), rows)
    assert whole.solution.cuts() == want.cuts() and (whole.L == plain_matrix(f)).all()
    other = rows.where("pos <= 117").unionByName(spark.createDataFrame([("all", 118, 0, 0)], rows.schema))
    branch = ex.extend_domain(state, other)  # from a state that another has already extended
    assert branch.columns is not state.columns and (whole.L == plain_matrix(f)).all()
    assert branch.f.n == 118 and branch.f[117][0].tolist() == [0]
    assert ex.set_ranges(whole, 9).solution.cuts() == dp.optimal_ranges(plain_matrix(f), 9).cuts()


def test_extension_and_repair_past_the_bounds(spark):
    f = sequence(40, 5)
    rows = rows_of(spark, f)
    beyond = rows.unionByName(spark.createDataFrame([("all", 41, 5000, 3), ("all", 41, 4, 1700)], rows.schema))
    g = lo.local_frontiers(beyond, Bounds(5001, 1701))
    want = dp.optimal_ranges(plain_matrix(g), 5)
    state = ex.extend_domain(ex.build(rows, f.bounds, 5), beyond)
    assert state.bounds == Bounds(5001, 1701) and (state.L == plain_matrix(g)).all() and state.solution.cuts() == want.cuts()
    moved = rows.where("pos != 20").unionByName(spark.createDataFrame([("all", 20, 2, 4000)], rows.schema))
    h = lo.local_frontiers(moved, Bounds(1000, 4001))
    state = ex.refresh_loss(ex.build(rows, f.bounds, 5), moved, [20])
    assert (state.L == plain_matrix(h)).all() and state.solution.cuts() == dp.optimal_ranges(plain_matrix(h), 5).cuts()


def test_sizes_are_checked_before_frontiers_are_held(spark, monkeypatch):
    f = sequence(30, 5)
    rows = rows_of(spark, f)
    monkeypatch.setattr(lo, "MAX_BROADCAST_BYTES", 200)
    for act in (lambda: lo.local_frontiers(rows, f.bounds), lambda: lo.loss_columns(spark, f), lambda: lo.matrix(spark, f), lambda: ca.approx_ranges(rows, f.bounds, 3, 20, 30)):
        with pytest.raises(ValueError):
            act()


def test_heuristic_forms_agree(spark):
    f = sequence(60, 4)
    rows = rows_of(spark, f)
    L = plain_matrix(f)
    got = [ca.approx_ranges(rows, f.bounds, 5, 15, 60, mode=m, L=L) for m in ("segments", "running", "matrix")]
    assert len({(s.total(), tuple(s.extra["cuts"])) for s in got}) == 1


def test_voptimal_without_a_matrix():
    v = np.random.default_rng(2).integers(0, 10**7, 80)
    for b in (1, 2, 7, 80):
        a, c = bl.voptimal_layers(v, b), dp.optimal_ranges(bl.squared_error_matrix(v), b)
        assert a.cuts() == c.cuts() and abs(a.total() - c.total()) < 1e-3


def test_points_without_a_coordinate_are_no_outcomes(spark):
    g = spark.createDataFrame([("a", 1, 3, 4), ("a", 1, None, 1), ("a", 1, 1, None), ("a", 1, 5, 2)], "ds string, t long, x long, y long")
    for how in ({}, {"salts": 3}):
        assert {(r["x"], r["y"]) for r in fr.frontier(g, **how).collect()} == {(3, 4), (5, 2)}


def test_antijoin_in_three_dimensions(spark):
    g = spark.createDataFrame([(1, 1, 2, 3), (1, 2, 2, 3), (1, 0, 9, 9), (1, 1, 2, 3)], "t long, x long, y long, z long")
    assert {tuple(r)[1:] for r in fr.frontier_antijoin(g, ["t"], ("x", "y", "z")).collect()} == {(1, 2, 3), (0, 9, 9)}
    flat = g.select(F.lit("d").alias("ds"), "t", "x", "y")
    assert {(r["x"], r["y"]) for r in fr.frontier_antijoin(flat).collect()} == {(r["x"], r["y"]) for r in fr.frontier(flat).collect()}
