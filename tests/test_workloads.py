"""The experiments take all of the tables."""

import inspect

from pyspark.sql import functions as F

from tradeoff_ranges.operators import frontier as fr
from tradeoff_ranges.plans import workloads as wl
from tradeoff_ranges.sources import grids

SF = "/root/testdata/sf0.001"


def test_sequence_holds_all_orders(spark):
    g = grids.family(spark, SF, "independent", width=1)
    low = g.agg(F.min("x"), F.min("y")).first()
    whole = {(r["x"], r["y"]) for r in fr.frontier(g.withColumn("t", F.lit(0)), ["t"]).collect()}
    for n in (200, 400):
        f, _ = wl.sequence(spark, SF, n)
        assert f.agg(F.max("pos")).first()[0] == n
        assert f.agg(F.min("x"), F.min("y")).first() == low
        assert {(r["x"], r["y"]) for r in fr.frontier(f.withColumn("t", F.lit(0)), ["t"]).collect()} == whole


def test_experiments_cover_the_survey(spark):
    default = lambda f: {k: p.default for k, p in inspect.signature(f).parameters.items()}
    assert max(default(wl.w1_loss_matrix)["more"]) == 2000 and set(default(wl.w1_loss_matrix)["kinds"]) == {"independent", "correlated", "anticorrelated"}
    assert default(wl.w2_dp_forms)["b"] == 20 and max(default(wl.w2_dp_forms)["sizes"]) == 400
    assert max(default(wl.w3_by_n)["sizes"]) == max(default(wl.w10_extend)["sizes"]) == 10000
    assert default(wl.w4_by_b)["n"] == default(wl.w5_by_m)["n"] == max(default(wl.w5_by_m)["cuts"]) == 5000
    names = {r["variant"] for r in wl.w7_distortion_real(spark, SF, rates=(50,)).collect()}
    assert {"optimal", "uniform", "maxdiff_x", "maxdiff_y", "voptimal_x", "voptimal_y", "maxdiff_frontier"} == names
    found = wl.w8_distortion_synthetic(spark, SF, sizes=(30,), laws=("none", "normal"), rates=(10, 100)).collect()
    assert len({r["ds"] for r in found}) == 3 * 2 * 2 and {r["n"] for r in found} == {30}
    rows = wl.w9_ratio(spark, SF, sizes=(40,), rates=(50, 100)).collect()
    assert {r["ds"].split()[0] for r in rows} >= {"independent", "correlated", "anticorrelated", "months", "days"}
    assert all(r["epsilon"] == 1 for r in rows if r["variant"].startswith("m/n=100%"))
