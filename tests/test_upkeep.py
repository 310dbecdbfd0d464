"""Frontiers from a table of updates."""

from tradeoff_ranges.streaming import upkeep


def test_latest_merges_versions_of_a_restarted_key(spark):
    rows = [("a", 1, [1, 5], [9, 4], 1), ("a", 1, [1, 5, 7], [9, 4, 2], 2), ("a", 1, [3], [5], 1), ("b", 1, [2], [2], 1), ("b", 1, [1], [3], 1)]
    updates = spark.createDataFrame(rows, "ds string, t long, x array<long>, y array<long>, version long")
    got = {tuple(r) for r in upkeep.latest(updates).collect()}
    assert got == {("a", 1, 1, 9), ("a", 1, 3, 5), ("a", 1, 5, 4), ("a", 1, 7, 2), ("b", 1, 1, 3), ("b", 1, 2, 2)}


def test_stream_equals_batch_after_a_key_has_timed_out(spark, tmp_path):
    """A key goes quiet until its state is dropped; its later outcomes, on time by ts, still
    meet the earlier ones, and dominated ones don't come back."""
    import datetime as dt

    from pyspark.sql import functions as F

    from tradeoff_ranges.operators import frontier as fr

    day, start = dt.timedelta(days=1), dt.datetime(2024, 1, 1)
    schema = "ds string, t timestamp, x long, y long, ts timestamp"
    batches = [
        [("a", 5, 5, 0), ("a", 2, 9, 1), ("b", 4, 4, 2)],
        [("b", 3, 8, 100)],  # moves the watermark far on
        [("b", 8, 3, 200)],
        [("b", 9, 9, 201)],
        [("a", 1, 1, 202), ("b", 1, 9, 202)],  # dominates all that the dropped state held
        [("a", 6, 6, 203)],
    ]
    source, out = f"{tmp_path}/in", f"{tmp_path}/out"
    query = None
    for k, rows in enumerate(batches):
        spark.createDataFrame([(ds, start, x, y, start + at * day) for ds, x, y, at in rows], schema).coalesce(1).write.mode("append").parquet(source)
        stream = spark.readStream.schema(schema).parquet(source)
        query = upkeep.frontier_stream(stream).writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/check").trigger(availableNow=True)
        query = query.foreachBatch(lambda batch, k: batch.write.mode("append").parquet(out)).start()
        query.awaitTermination()
    updates = spark.read.parquet(out)
    restarted = updates.where("ds = 'a'").groupBy("version").count().where("count > 1").count()
    assert restarted, "the state of a was meant to be dropped in between"
    want = {tuple(r) for r in fr.frontier(spark.read.parquet(source)).select("ds", F.col("t").cast("timestamp"), "x", "y").collect()}
    assert {tuple(r) for r in upkeep.latest(updates).collect()} == want
