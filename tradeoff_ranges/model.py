"""Outcomes, positions and the bound of the outcome space.

A *grid* is a set of outcomes (x, y) at one value t of the profiled parameter, smaller is
better on both axes. Long tables have columns ds (dataset), t, x, y; ``positions`` numbers
the values of t densely from 1 in each ds.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

#: What is sent to every task at once may not be larger.
MAX_BROADCAST_BYTES = 256 << 20


@dataclass(frozen=True)
class Axis:
    """One goal: a numeric expression, whether larger is better, and its quantum."""

    column: Column
    maximise: bool = False
    scale: float = 1.0

    def quantised(self) -> Column:
        value = F.round(self.column.cast("double") * self.scale).cast("long")
        return -value if self.maximise else value


def project(df: DataFrame, t: Column, x: Axis, y: Axis, ds: Column | None = None) -> DataFrame:
    """ds, t, x, y without null and NaN outcomes, as a set. A maximised axis is reflected;
    ``shift_to_zero`` brings it back above zero."""
    out = df.select((F.lit("all") if ds is None else ds).alias("ds"), t.alias("t"), x.quantised().alias("x"), y.quantised().alias("y"), x.column.alias("vx"), y.column.alias("vy"))
    sound = F.col("t").isNotNull() & F.col("x").isNotNull() & F.col("y").isNotNull() & ~F.isnan(F.col("vx").cast("double")) & ~F.isnan(F.col("vy").cast("double"))
    return out.where(sound).select("ds", "t", "x", "y").distinct()


def shift_to_zero(grids: DataFrame) -> DataFrame:
    low = grids.agg(F.min("x").alias("lx"), F.min("y").alias("ly"))
    return grids.crossJoin(F.broadcast(low)).select("ds", "t", (F.col("x") - F.col("lx")).alias("x"), (F.col("y") - F.col("ly")).alias("y"))


def positions(grids: DataFrame) -> DataFrame:
    """ds, t, pos: one row per value of t, so the window sorts n rows, not the outcomes."""
    return grids.select("ds", "t").distinct().withColumn("pos", F.row_number().over(Window.partitionBy("ds").orderBy("t")).cast("long"))


def with_positions(frontiers: DataFrame) -> DataFrame:
    return frontiers.join(positions(frontiers), ["ds", "t"])


@dataclass(frozen=True)
class Bounds:
    """The space is [0, x) by [0, y). ``cells`` counts whole points, so a bound is one
    beyond the largest value; ``area`` takes the largest value itself."""

    x: int
    y: int

    @staticmethod
    def of(grids: DataFrame, measure: str = "cells") -> "Bounds":
        r = grids.agg(F.max("x"), F.max("y")).first()
        add = {"cells": 1, "area": 0}[measure]
        return Bounds(int(r[0] or 0) + add, int(r[1] or 0) + add)

    def check(self, n: int) -> None:
        """Losses are exact 64-bit numbers; refuse a space in which they could overflow."""
        if n * self.x * self.y >= 1 << 63:
            raise OverflowError("quantise the axes: positions x bound x bound passes 63 bits")


def rebase_cover(cover: Column, xmin: Column, ymin: Column, old: Bounds, new: Bounds) -> Column:
    """A cover under larger bounds, from the old one and the least x and y of its frontier."""
    return cover + F.lit(new.y - old.y) * (F.lit(old.x) - xmin) + F.lit(new.x - old.x) * (F.lit(new.y) - ymin)
