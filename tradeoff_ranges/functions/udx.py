"""SQL surface: pandas functions on packed frontiers, a grouped aggregate, a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import Bounds
from ..operators import staircase as sc
from ..operators.dp import optimal_ranges
from ..operators.loss import matrix_here

POINTS = T.ArrayType(T.StructType([T.StructField("x", T.LongType()), T.StructField("y", T.LongType())]))

RANGES = T.StructType([T.StructField("ds", T.StringType()), T.StructField("range_id", T.IntegerType()), *(T.StructField(k, T.LongType()) for k in ("lo_pos", "hi_pos", "total_loss"))])


def _arrays(points) -> tuple[np.ndarray, np.ndarray]:
    pts = [(p["x"], p["y"]) for p in points]
    return np.array([p[0] for p in pts], np.int64), np.array([p[1] for p in pts], np.int64)


def _reduced(x: np.ndarray, y: np.ndarray) -> list[dict]:
    empty = np.zeros(0, np.int64)
    return [{"x": int(a), "y": int(b)} for a, b in zip(*sc.merge(x, y, empty, empty), strict=True)]


@F.pandas_udf(T.LongType())
def cover_area_udf(pts: pd.Series, bx: pd.Series, by: pd.Series) -> pd.Series:
    return pd.Series([sc.cover(*_arrays(p), Bounds(int(x), int(y))) for p, x, y in zip(pts, bx, by, strict=True)])


@F.pandas_udf(T.LongType())
def frontier_distance_udf(a: pd.Series, b: pd.Series, bx: pd.Series, by: pd.Series) -> pd.Series:
    return pd.Series([sc.distance(*_arrays(p), *_arrays(q), Bounds(int(x), int(y))) for p, q, x, y in zip(a, b, bx, by, strict=True)])


@F.pandas_udf(POINTS)
def frontier_agg(x: pd.Series, y: pd.Series) -> list:
    """Packed frontier of a group. For groups that fit a task: reduce with ``frontier`` first."""
    return _reduced(x.to_numpy(np.int64), y.to_numpy(np.int64))


@F.pandas_udf(T.LongType())
def cover_agg(x: pd.Series, y: pd.Series, bx: pd.Series, by: pd.Series) -> int:
    """Cover of the frontier of a group. For groups that fit a task: reduce with ``frontier`` first."""
    none = np.zeros(0, np.int64)
    return sc.cover(*sc.merge(none, none, x.to_numpy(np.int64), y.to_numpy(np.int64)), Bounds(int(bx.iloc[0]), int(by.iloc[0])))


def recommend(rows: pd.DataFrame, b: int) -> list[tuple[int, int, int, int]]:
    """range_id, lo_pos, hi_pos, total_loss of one dataset's frontiers (pos, x, y)."""
    n = int(rows["pos"].max())
    bounds = Bounds(int(rows["bx"].iloc[0]), int(rows["by"].iloc[0]))
    f = sc.of_rows(rows["pos"].to_numpy(), rows["x"].to_numpy(), rows["y"].to_numpy(), n, bounds)
    s = optimal_ranges(matrix_here(f), min(b, n))
    cuts = s.cuts()
    return [(k + 1, lo + 1, hi, s.total()) for k, (lo, hi) in enumerate(zip([0, *cuts[:-1]], cuts, strict=True))]


@F.udtf(returnType=RANGES)
class RecommendRanges:
    """recommend_ranges(TABLE(frontiers) PARTITION BY ds, b): one dataset a partition."""

    def __init__(self):
        self.rows, self.ds, self.b = [], None, 1

    def eval(self, row, b: int):
        self.ds, self.b = row["ds"], b
        self.rows.append((row["pos"], row["x"], row["y"], row["bx"], row["by"]))

    def terminate(self):
        if self.rows:
            for r in recommend(pd.DataFrame(self.rows, columns=["pos", "x", "y", "bx", "by"]), self.b):
                yield (self.ds, *r)


def register(spark: SparkSession) -> None:
    spark.udf.register("cover_area", cover_area_udf)
    spark.udf.register("frontier_distance", frontier_distance_udf)
    spark.udf.register("frontier_agg", frontier_agg)
    spark.udf.register("cover_agg", cover_agg)
    spark.udtf.register("recommend_ranges", RecommendRanges)
