"""Baselines: fixed widths, and one-goal histograms that ignore the trade-off."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Bounds
from .candidates import candidate_cuts
from .dp import Solution


def uniform_cuts(n: int, b: int, literal: bool = False) -> list[int]:
    """b parts of n div b positions and the rest; ``literal``: parts of n div b positions until n is used up."""
    width = max(1, n // b)
    if literal:
        return sorted({*range(width, n + 1, width), n})
    return sorted({*(width * k for k in range(1, b + 1)), n})


def series(frontiers_or_grids: DataFrame, axis: str) -> DataFrame:
    """pos, v: the best value of one goal at each position."""
    return frontiers_or_grids.groupBy("pos").agg(F.min(axis).alias("v"))


def maxdiff_cuts(values: DataFrame, b: int, n: int) -> list[int]:
    """Cuts at the b - 1 largest jumps of the series."""
    following = values.select((F.col("pos") - 1).alias("pos"), F.col("v").alias("w"))
    top = values.join(following, "pos").select("pos", F.abs(F.col("v") - F.col("w")).alias("gap")).orderBy(F.desc("gap"), "pos").limit(b - 1)
    return sorted([*(r["pos"] for r in top.collect()), n])


def squared_error_columns(v: np.ndarray):
    """For every end, the sum of squared deviations from the mean of the ranges that end there,
    by start; from prefix sums, one column at a time."""
    v = v.astype(np.float64) - np.floor(np.mean(v))  # small numbers lose fewer digits
    s, q = np.concatenate([[0], np.cumsum(v)]), np.concatenate([[0], np.cumsum(v * v)])
    for i in range(len(v)):
        total = s[i + 1] - s[: i + 1]
        yield np.maximum(q[i + 1] - q[: i + 1] - total * total / np.arange(i + 1, 0, -1), 0.0)


def squared_error_matrix(v: np.ndarray) -> np.ndarray:
    """The same as a matrix, for the comparisons of small n."""
    out = np.zeros((len(v), len(v)), np.float64, "F")
    for i, column in enumerate(squared_error_columns(v)):
        out[: i + 1, i] = column
    return out


def voptimal_layers(v: np.ndarray, b: int) -> Solution:
    """Least squared error for 1..b ranges. No matrix is held: each end's column is made once
    and serves all layers, so memory is n x b."""
    n = len(v)
    b = min(b, n)
    cost, prev = np.full((b, n), np.inf), np.zeros((b, n), np.int64)
    for i, column in enumerate(squared_error_columns(v)):
        cost[0, i] = column[0]
        for k in range(1, min(b, i + 1)):
            tried = (cost[k - 1, k - 1 : i] + column[k:])[::-1]
            at = int(tried.argmin())
            cost[k, i], prev[k, i] = tried[at], i - at
    return Solution(list(cost), list(prev), 0, b)


def voptimal_cuts(values: DataFrame, b: int) -> list[int]:
    """Cuts of least squared error inside ranges, by dynamic programming over prefix sums."""
    t = values.orderBy("pos").select("v").toArrow()
    return voptimal_layers(t.column(0).to_numpy(), b).cuts()


def maxdiff_frontier_cuts(frontiers: DataFrame, bounds: Bounds, b: int, n: int) -> list[int]:
    return candidate_cuts(frontiers, bounds, b, n)


def single_goal_cuts(frontiers: DataFrame, axis: str, b: int) -> list[int]:
    return voptimal_cuts(series(frontiers, axis), b)


def histogram_1d(grids: DataFrame, axis: str, buckets: int, low: int, high: int) -> DataFrame:
    """pos, bucket, n: an equal-width histogram of one goal at each position."""
    bucket = F.least(F.floor((F.col(axis) - low) * buckets / (high - low)).cast("long"), F.lit(buckets - 1))
    return grids.groupBy("pos", bucket.alias("bucket")).agg(F.count("*").alias("n"))
