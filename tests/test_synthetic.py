"""Synthetic outcomes come from the lines, or are drawn by the data source."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from tradeoff_ranges.sources import grids, synthetic

SF = "/root/testdata/sf0.001"


def test_query_reads_the_lines(spark, tmp_path):
    """Frontiers follow the table: other lines, other outcomes."""
    run = entry.queries()["synthetic_source"]
    whole = run(spark, SF)
    assert any(f.endswith("/lineitem.parquet") for f in whole.inputFiles())
    assert whole.select("t").distinct().count() == 40
    lines = grids.table(spark, SF, "lineitem")
    best = lines.withColumn("l_extendedprice", F.lit(900.0)).withColumn("l_shipdate", F.lit("1995-01-01").cast("timestamp")).limit(1)
    lines.unionByName(best.select(lines.columns)).write.parquet(f"{tmp_path}/lineitem.parquet")
    added = {tuple(r) for r in run(spark, str(tmp_path)).collect()} - {tuple(r) for r in whole.collect()}
    assert [r[2:] for r in added] == [(0, 8999)]


def test_data_source_draws_the_same_kinds(spark):
    synthetic.register(spark)
    for kind in ("independent", "correlated", "anticorrelated"):
        rows = spark.read.format("tradeoff_synth").options(n=3, size=50, kind=kind, partitions=2).load().collect()
        want = [(kind, t, int(x), int(y)) for t in range(3) for x, y in zip(*synthetic.draw(kind, 50, t, 1), strict=True)]
        assert sorted(map(tuple, rows)) == sorted(want)
