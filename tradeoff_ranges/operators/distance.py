"""Cover of a frontier (how much of the space it dominates) and distance of two."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..model import Bounds
from .frontier import frontier


def cover_area(frontiers: DataFrame, bounds: Bounds, keys: list[str]) -> DataFrame:
    """keys, cover, xmin, ymin, n_pts. The strip of each point ends at its left neighbour's y."""
    above = F.coalesce(F.lag("y").over(Window.partitionBy(*keys).orderBy("x")), F.lit(bounds.y).cast("long"))
    strips = frontiers.withColumn("strip", (F.lit(bounds.x) - F.col("x")) * (above - F.col("y")))
    return strips.groupBy(*keys).agg(F.sum("strip").alias("cover"), F.min("x").alias("xmin"), F.min("y").alias("ymin"), F.count("*").alias("n_pts"))


def distance(a: DataFrame, b: DataFrame, bounds: Bounds, keys: list[str]) -> DataFrame:
    """keys, dist of the frontiers with equal keys: what two dominate together, twice,
    less what each dominates. Both inputs are frontiers (keys, x, y)."""
    sides = a.select(*keys, "x", "y").withColumn("side", F.lit(0)).unionByName(b.select(*keys, "x", "y").withColumn("side", F.lit(1)))
    own = cover_area(sides, bounds, [*keys, "side"]).groupBy(*keys).agg(F.sum("cover").alias("own"))
    merged = cover_area(frontier(sides, keys), bounds, keys).select(*keys, F.col("cover").alias("both"))
    return merged.join(own, keys).select(*keys, (2 * F.col("both") - F.col("own")).alias("dist"))


def distance_sweep(a: DataFrame, b: DataFrame, bounds: Bounds, keys: list[str]) -> DataFrame:
    """The same by one sweep over the x of both: the gap of the two heights, times the step."""
    sides = a.select(*keys, "x", F.col("y").alias("ya"), F.lit(None).cast("long").alias("yb")).unionByName(b.select(*keys, "x", F.lit(None).cast("long").alias("ya"), F.col("y").alias("yb")))
    steps = sides.groupBy(*keys, "x").agg(F.min("ya").alias("ya"), F.min("yb").alias("yb"))
    order = Window.partitionBy(*keys).orderBy("x")
    so_far = order.rowsBetween(Window.unboundedPreceding, 0)
    height = lambda c: F.coalesce(F.last(c, ignorenulls=True).over(so_far), F.lit(bounds.y).cast("long"))
    step = F.coalesce(F.lead("x").over(order), F.lit(bounds.x).cast("long")) - F.col("x")
    return steps.withColumn("gap", F.abs(height("ya") - height("yb")) * step).groupBy(*keys).agg(F.sum("gap").alias("dist"))


def distance_raster(a: DataFrame, b: DataFrame, bounds: Bounds, keys: list[str]) -> DataFrame:
    """The same cell by cell along the shorter axis; for small spaces, as a check."""
    cells = F.explode(F.sequence(F.lit(0), F.lit(bounds.y - 1))).alias("cell")

    def widths(f: DataFrame, name: str) -> DataFrame:
        hit = F.when(F.col("y") <= F.col("cell"), F.col("x"))
        return f.select(*keys, "x", "y", cells).groupBy(*keys, "cell").agg((F.lit(bounds.x) - F.coalesce(F.min(hit), F.lit(bounds.x).cast("long"))).alias(name))

    both = widths(a, "wa").join(widths(b, "wb"), [*keys, "cell"])
    return both.groupBy(*keys).agg(F.sum(F.abs(F.col("wa") - F.col("wb"))).alias("dist"))


def adjacent_distance(frontiers: DataFrame, bounds: Bounds) -> DataFrame:
    """ds, pos, dist: the distance of each position's frontier to the next one's."""
    here = frontiers.select("ds", "pos", "x", "y")
    last = here.groupBy("ds").agg(F.max("pos").alias("last"))
    own = here.join(F.broadcast(last), "ds").where("pos < last").drop("last")
    following = here.where("pos > 1").select("ds", (F.col("pos") - 1).alias("pos"), "x", "y")
    return distance(own, following, bounds, ["ds", "pos"])
