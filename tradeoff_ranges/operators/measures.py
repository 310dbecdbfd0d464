"""Result tables of a cut list, and the measures of loss and accuracy."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..model import Bounds
from .distance import cover_area, distance
from .frontier import frontier


def range_rows(spark, cuts: list[int]) -> DataFrame:
    """range_id, lo_pos, hi_pos, n_members."""
    rows = [(k + 1, lo + 1, hi, hi - lo) for k, (lo, hi) in enumerate(zip([0, *cuts[:-1]], cuts, strict=True))]
    return spark.createDataFrame(rows, "range_id int, lo_pos long, hi_pos long, n_members long")


def members(frontiers: DataFrame, cuts: list[int]) -> DataFrame:
    """range_id beside each row. The b ranges are tiny and broadcast."""
    r = range_rows(frontiers.sparkSession, cuts).select("range_id", "lo_pos", "hi_pos")
    return frontiers.join(F.broadcast(r), F.col("pos").between(F.col("lo_pos"), F.col("hi_pos"))).drop("lo_pos", "hi_pos")


def representatives(frontiers: DataFrame, cuts: list[int]) -> DataFrame:
    """range_id, x, y: the frontier that stands for all grids of a range."""
    return frontier(members(frontiers, cuts), ["range_id"])


def range_losses(frontiers: DataFrame, cuts: list[int], bounds: Bounds) -> DataFrame:
    """range_id, lo_pos, hi_pos, n_members, loss."""
    placed = members(frontiers, cuts)
    merged = cover_area(frontier(placed, ["range_id"]), bounds, ["range_id"]).select("range_id", "cover")
    owned = cover_area(placed, bounds, ["range_id", "pos"]).groupBy("range_id").agg(F.sum("cover").alias("owned"))
    rows = range_rows(frontiers.sparkSession, cuts)
    return rows.join(merged, "range_id").join(owned, "range_id").select("range_id", "lo_pos", "hi_pos", "n_members", (F.col("n_members") * F.col("cover") - F.col("owned")).alias("loss"))


def total_loss(frontiers: DataFrame, cuts: list[int], bounds: Bounds) -> DataFrame:
    return range_losses(frontiers, cuts, bounds).agg(F.sum("loss").alias("total_loss"))


def interest(frontiers: DataFrame, bounds: Bounds, keys: list[str], measure: str = "cells") -> DataFrame:
    """g: the distance from the worst corner alone; how much a frontier offers."""
    less = {"cells": 1, "area": 0}[measure]
    return cover_area(frontiers, bounds, keys).select(*keys, (F.col("cover") - less).alias("g"))


def rank_ranges(frontiers: DataFrame, cuts: list[int], bounds: Bounds) -> DataFrame:
    """range_id, g, rank: the most interesting range first."""
    g = interest(representatives(frontiers, cuts), bounds, ["range_id"])
    return g.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("g"), "range_id")))


def distortion(frontiers: DataFrame, cuts: list[int], bounds: Bounds) -> DataFrame:
    """delta: mean over positions of distance to the representative relative to the
    position's own g; positions where that is undefined are counted apart."""
    placed = members(frontiers, cuts)
    rep = frontier(placed, ["range_id"])
    each = placed.select("range_id", "pos").distinct().join(rep, "range_id").select("pos", "x", "y")
    dist = distance(each, frontiers, bounds, ["pos"])
    rate = dist.join(interest(frontiers, bounds, ["pos"]), "pos").select("dist", "g", F.when(F.col("dist") == 0, 0.0).when(F.col("g") > 0, F.col("dist") / F.col("g")).alias("rate"))
    return rate.agg(F.round(F.avg("rate"), 6).alias("delta"), F.count(F.when(F.col("rate").isNull(), 1)).alias("n_undefined"))


def approximation_ratio(optimal: int, heuristic: int) -> float:
    return 1.0 if optimal == heuristic == 0 else optimal / heuristic


def sizes(grids: DataFrame, frontiers: DataFrame) -> DataFrame:
    """ds, n, avg_grid, avg_frontier."""
    size = lambda df, name: df.groupBy("ds", "t").agg(F.count("*").alias(name))
    both = size(grids, "g").join(size(frontiers, "f"), ["ds", "t"])
    return both.groupBy("ds").agg(F.count("*").alias("n"), F.round(F.avg("g"), 6).alias("avg_grid"), F.round(F.avg("f"), 6).alias("avg_frontier"))
