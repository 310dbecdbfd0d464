"""Losses by definition."""

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


def test_direct_losses_cover_all_ranges(spark):
    have = entry.queries()
    whole = {(r["j"], r["i"]): (r["n_members"], r["loss"]) for r in have["loss_matrix_naive"](spark, SF).collect()}
    assert {(r["j"], r["i"]): r["loss"] for r in have["range_loss_direct_whole"](spark, SF).collect()} == {k: v for k, (_, v) in whole.items()}
    assert {(r["j"], r["i"]): r["loss"] for r in have["loss_mean_whole"](spark, SF).collect()} == {k: round(v / n, 6) for k, (n, v) in whole.items()}
