"""Frontiers kept up to date from a stream of outcomes.

A new outcome can only matter if no kept point dominates it, so the state of a key is its
frontier alone. Merging is commutative and idempotent: order and duplicates don't matter.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import staircase as sc
from ..operators.frontier import frontier

UPDATE_SCHEMA = "ds string, t timestamp, x array<long>, y array<long>, version long"
DAY_MS = 86_400_000
STATE_SCHEMA = "x array<long>, y array<long>, version long"


def _update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    if state.hasTimedOut:
        state.remove()
        return
    x, y, version = state.get if state.exists else ([], [], 0)
    x, y = np.array(x, np.int64), np.array(y, np.int64)
    before, newest = (x.tolist(), y.tolist()), state.getCurrentWatermarkMs()
    for frame in frames:
        newest = max(newest, int(frame["ts"].max().timestamp() * 1000))
        x, y = sc.merge(x, y, frame["x"].to_numpy(np.int64), frame["y"].to_numpy(np.int64))
    if (x.tolist(), y.tolist()) != before:
        version += 1
        yield pd.DataFrame({"ds": [key[0]], "t": [key[1]], "x": [x.tolist()], "y": [y.tolist()], "version": [version]})
    state.update((x.tolist(), y.tolist(), version))
    state.setTimeoutTimestamp(newest + DAY_MS)


def frontier_stream(outcomes: DataFrame, retention: str = "30 days") -> DataFrame:
    """``outcomes``: ds, t, x, y, ts (a stream). Emits a key's frontier whenever it changes.
    The state of a key is dropped once the watermark is a day past its last news."""
    rows = outcomes.withColumn("t", F.col("t").cast("timestamp")).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", retention)
    return rows.groupBy("ds", "t").applyInPandasWithState(_update, UPDATE_SCHEMA, STATE_SCHEMA, "update", GroupStateTimeout.EventTimeTimeout)


def latest(updates: DataFrame) -> DataFrame:
    """ds, t, x, y from a table of updates: all versions of each key merged, unpacked. A key
    whose state was dropped starts anew at version 1, so the last version is not enough."""
    points = updates.select("ds", "t", F.inline(F.arrays_zip(F.col("x"), F.col("y"))))
    return frontier(points).select("ds", "t", "x", "y")


def windowed_grids(outcomes: DataFrame, size: str, slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Tumbling or sliding windows as the parameter: window start t, x, least y. Append mode."""
    rows = outcomes.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return rows.groupBy("ds", F.window("ts", size, slide).alias("w"), "x").agg(F.min("y").alias("y")).select("ds", F.col("w.start").alias("t"), "x", "y")


def session_grids(outcomes: DataFrame, gap: str) -> DataFrame:
    """Sessions of events without a longer gap as the parameter (batch or stream)."""
    return outcomes.withColumn("ts", F.col("ts").cast("timestamp")).groupBy("ds", F.session_window("ts", gap).alias("w")).agg(F.min("x").alias("x"), F.min("y").alias("y"), F.count("*").alias("n")).select("ds", F.col("w.start").alias("t"), "x", "y", "n")


def upsert_outcomes(frontiers: DataFrame, outcomes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Batch twin: new frontiers, and the keys whose frontier changed."""
    new = frontier(frontiers.select("ds", "t", "x", "y").unionByName(outcomes.select("ds", "t", "x", "y")))
    changed = new.join(frontiers, ["ds", "t", "x", "y"], "left_anti").select("ds", "t").distinct()
    return new, changed


def route_late(batch: DataFrame, newest: str, delay: str) -> tuple[DataFrame, DataFrame]:
    """On-time and late rows of a micro-batch, against the newest time seen before it.
    For ``foreachBatch``: late rows go to a sink of their own and are merged from there."""
    limit = F.lit(newest).cast("timestamp") - F.expr(f"interval {delay}")
    late = F.col("ts") < limit
    return batch.where(~late), batch.where(late)


def write_upkeep(outcomes: DataFrame, updates: str, late: str, checkpoint: str, delay: str = "1 day"):
    """Starts the stream of raw outcomes: frontiers of each batch to ``updates``, rows behind
    the newest time by more than ``delay`` to ``late``. Both are Parquet folders. After a
    restart the newest time is learned anew; merging is idempotent, so nothing is lost."""
    newest = {"ts": "1970-01-01"}

    def each(batch: DataFrame, k: int) -> None:
        fresh, old = route_late(batch, newest["ts"], delay)
        frontier(fresh).write.mode("append").parquet(updates)
        old.write.mode("append").parquet(late)
        top = batch.agg(F.max("ts").cast("string")).first()[0]
        newest["ts"] = max(newest["ts"], top or newest["ts"])

    return outcomes.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
