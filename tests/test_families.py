"""Families of sequences from one pass over the lines, reduced before anything is shuffled."""

import numpy as np
from pyspark.sql import functions as F

from tradeoff_ranges.model import Bounds, with_positions
from tradeoff_ranges.operators import frontier as fr
from tradeoff_ranges.plans import workloads as wl
from tradeoff_ranges.sources import grids

SF = "/root/testdata/sf0.001"


def test_tasks_reduce_all_their_batches(spark):
    rng = np.random.default_rng(3)
    rows = [(int(k), int(x), int(y), int(z)) for k, x, y, z in zip(rng.integers(0, 9, 30000) * 10**9, rng.integers(0, 50, 30000), rng.integers(-90, 90, 30000), rng.integers(-(2**60), 2**60, 30000), strict=True)]
    points = spark.createDataFrame(rows, "k long, x long, y long, z long").repartition(2).cache()
    for buffer in (1, 500, 1 << 20):
        got = fr.frontiers_by_task(points, "k", "x", ["y", "z"], buffer)
        for axis in ("y", "z"):
            want = fr.frontier(points.select("k", "x", F.col(axis).alias("y")), ["k"])
            assert {tuple(r) for r in fr.frontier(got.where(F.col("axis") == axis), ["k"]).collect()} == {tuple(r) for r in want.collect()}
        assert got.count() < 3000
    assert fr.frontiers_by_task(points.where("k < 0"), "k", "x", ["y"]).count() == 0


def test_families_equal_each_alone(spark):
    sizes, laws = (7, 12, 30, 1500), ("none", "zipf", "normal_shift", "random_shift")
    span = grids.orders_span(spark, SF)
    rows = {}
    for r in wl.sequences(spark, SF, sizes, wl.KINDS, laws).collect():
        rows.setdefault(r["ds"], set()).add((r["pos"], r["x"], r["y"], r["bx"], r["by"]))
    assert len(rows) == len(sizes) * len(wl.KINDS) * len(laws)
    for ds in ("independent none 1500", "independent random_shift 12", "correlated zipf 30", "correlated normal_shift 7", "anticorrelated normal_shift 12", "anticorrelated none 30"):
        kind, law, n = ds.split()
        g = grids.family(spark, SF, kind, law=law, blocks=(int(n), span)).cache()
        b = Bounds.of(g)
        want = {(r["pos"], r["x"], r["y"], b.x, b.y) for r in with_positions(fr.frontier(g)).collect()}
        assert rows[ds] == want
        f, bounds = wl.sequence(spark, SF, int(n), kind, law)
        assert bounds == b and {(r["pos"], r["x"], r["y"]) for r in f.collect()} == {w[:3] for w in want}


def test_outcomes_are_not_written(spark, monkeypatch):
    """The outcomes of all families at once were written and shuffled: 72 times the lines."""
    written, saved = [], wl.saved

    def counting(df, name):
        out = saved(df, name)
        written.append(out.count())
        return out

    monkeypatch.setattr(wl, "saved", counting)
    wl.sequences(spark, "/root/testdata/sf0.01", (20, 40), ("independent", "correlated"), ("none", "normal"))
    assert sum(written) < 10_000  # of 60,000 lines
    written.clear()
    wl.sequence(spark, "/root/testdata/sf0.01", 40)
    assert sum(written) < 2_000
