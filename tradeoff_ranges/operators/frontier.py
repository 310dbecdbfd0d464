"""Non-dominated outcomes: each grid reduced to its frontier, and frontiers merged."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..model import Bounds


def dominates(px: Column, py: Column, qx: Column, qy: Column) -> Column:
    """p dominates another point q."""
    return (px <= qx) & (py <= qy) & ((px < qx) | (py < qy))


def _sweep(points: DataFrame, keys: list[str]) -> DataFrame:
    before = F.min("y").over(Window.partitionBy(*keys).orderBy("x").rowsBetween(Window.unboundedPreceding, -1))
    return points.withColumn("before", before).where(F.col("before").isNull() | (F.col("y") < F.col("before"))).drop("before")


def _local(batches, keys: list[str]):
    """Frontiers inside each Arrow batch: shrinks the outcomes before they are shuffled."""
    for batch in batches:
        table = pa.Table.from_batches([batch]).sort_by([(k, "ascending") for k in [*keys, "x", "y"]])
        n = table.num_rows
        if n:
            new = np.zeros(n, bool)
            for k in keys:
                codes = table.column(k).combine_chunks().dictionary_encode().indices.to_numpy(zero_copy_only=False)
                new[1:] |= codes[1:] != codes[:-1]
            group = np.cumsum(new)
            y = table.column("y").to_numpy()
            rank = np.unique(y, return_inverse=True)[1]
            # groups descend in blocks, so one running minimum serves all of them
            low = np.minimum.accumulate(rank - group * (len(y) + 1))
            keep = np.ones(n, bool)
            keep[1:] = low[1:] < low[:-1]
            yield from table.filter(pa.array(keep)).to_batches()


def _least(key: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The frontiers of the groups of ``key``; small whole numbers sort as one."""
    names, group = np.unique(key, return_inverse=True)
    x0, y0 = int(x.min()), int(y.min())
    wide, high = int(x.max()) - x0 + 1, int(y.max()) - y0 + 1
    packed = len(names) * wide * high < 1 << 63
    if packed:
        at = np.sort((group * wide + (x - x0)) * high + (y - y0))
        at, y = np.divmod(at, high)
        group, x = np.divmod(at, wide)
        x = x + x0
    else:
        order = np.lexsort((y, x, group))
        group, x = group[order], x[order]
        heights, y = np.unique(y[order], return_inverse=True)
        high = len(heights)
    low = np.minimum.accumulate(y - group * high)  # groups descend in blocks
    keep = np.ones(len(y), bool)
    keep[1:] = low[1:] < low[:-1]
    y = y[keep]
    return names[group[keep]], x[keep], y + y0 if packed else heights[y]


def frontiers_by_task(points: DataFrame, key: str, x: str, axes: list[str], buffer: int = 1 << 20) -> DataFrame:
    """axis, key, x, y: for every one of several second axes the frontiers of the groups among
    the points that one task reads, over all of its batches. Only these need a shuffle."""

    def run(batches):
        kept = {a: [] for a in axes}
        held = 0

        def reduce():
            for a, parts in kept.items():
                if parts:
                    kept[a] = [_least(*(np.concatenate(c) for c in zip(*parts, strict=True)))]
            return sum(len(part[0]) for parts in kept.values() for part in parts)

        fresh = 0
        for batch in batches:
            if not batch.num_rows:
                continue
            k, v = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for at, a in enumerate(axes, 2):
                kept[a].append((k, v, batch.column(at).to_numpy()))
            fresh += batch.num_rows
            if fresh >= max(buffer, held):
                held, fresh = reduce(), 0
        reduce()
        for a, parts in kept.items():
            for part in parts:
                n = len(part[0])
                for lo in range(0, n, 1 << 16):
                    rows = [pa.array(c[lo : lo + (1 << 16)], pa.int64()) for c in part]
                    yield pa.RecordBatch.from_arrays([pa.array([a] * len(rows[0])), *rows], ["axis", key, "x", "y"])

    return points.select(F.col(key).cast("long"), F.col(x).cast("long"), *(F.col(a).cast("long") for a in axes)).mapInArrow(run, f"axis string, {key} long, x long, y long")


def frontier(grids: DataFrame, keys: list[str] | None = None, local: bool = False, salts: int = 1) -> DataFrame:
    """Points of each group that no other point of the group dominates. Points without x or
    without y are no outcomes and are left out.

    The least y of each x is a partial aggregate. ``local`` adds a pass over Arrow batches
    before the first shuffle (for axes with very many values); ``salts`` sweeps a hot group
    in that many parts first: merging frontiers is associative."""
    keys = keys or ["ds", "t"]
    points = grids.select(*keys, "x", "y").where(F.col("x").isNotNull() & F.col("y").isNotNull())
    if local:
        points = points.mapInArrow(lambda it: _local(it, keys), points.schema)
    points = points.groupBy(*keys, "x").agg(F.min("y").alias("y"))
    if salts > 1:
        points = _sweep(points.withColumn("salt", F.pmod(F.xxhash64("x"), F.lit(salts))), [*keys, "salt"]).drop("salt")
    return _sweep(points, keys)


def frontier_antijoin(grids: DataFrame, keys: list[str] | None = None, axes: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """By definition, in any number of dimensions: quadratic inside a group, for checks."""
    keys = keys or ["ds", "t"]
    p, q = grids.select(*keys, *axes).distinct().alias("p"), grids.select(*keys, *axes).distinct().alias("q")
    same = [F.col(f"p.{k}").eqNullSafe(F.col(f"q.{k}")) for k in keys]
    below = [F.col(f"q.{a}") <= F.col(f"p.{a}") for a in axes]
    if len(axes) == 2:
        x, y = axes
        on = reduce(lambda a, c: a & c, [dominates(F.col(f"q.{x}"), F.col(f"q.{y}"), F.col(f"p.{x}"), F.col(f"p.{y}")), *same])
    else:
        less = reduce(lambda a, c: a | c, [F.col(f"q.{a}") < F.col(f"p.{a}") for a in axes])
        on = reduce(lambda a, c: a & c, [less, *same, *below])
    return p.join(q, on, "left_anti")


def redundant(grids: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The dominated points: all that the frontier leaves out."""
    keys = keys or ["ds", "t"]
    return grids.select(*keys, "x", "y").distinct().join(frontier(grids, keys), [*keys, "x", "y"], "left_anti")


def pack(frontiers: DataFrame, bounds: Bounds, keys: list[str]) -> DataFrame:
    """One row per group: pts (x rises, y falls), xmin, ymin, n_pts, cover."""
    rows = frontiers.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("x", "y"))).alias("pts"))
    return rows.select(*keys, "pts", F.element_at("pts", 1)["x"].alias("xmin"), F.element_at("pts", -1)["y"].alias("ymin"), F.size("pts").alias("n_pts"), packed_cover("pts", bounds).alias("cover"))


def packed_cover(pts: str, bounds: Bounds) -> Column:
    """Cover of a packed frontier in one fold."""
    start = F.struct(F.lit(bounds.y).cast("long").alias("y"), F.lit(0).cast("long").alias("s"))
    return F.aggregate(pts, start, lambda a, p: F.struct(p["y"].alias("y"), (a["s"] + (F.lit(bounds.x) - p["x"]) * (a["y"] - p["y"])).alias("s")), lambda a: a["s"])


def unpack(packed: DataFrame, keys: list[str]) -> DataFrame:
    return packed.select(*keys, F.inline("pts"))


def covers(a: str, b: str) -> Column:
    """Whether packed frontier ``a`` covers ``b``: each point of b has one of a at or below it."""
    return F.forall(b, lambda q: F.exists(a, lambda p: (p["x"] <= q["x"]) & (p["y"] <= q["y"])))


def merge_frontiers(frontiers: DataFrame, by: list[str]) -> DataFrame:
    """The representative frontier of each group of frontiers."""
    return frontier(frontiers, by)


def merge_naive(grids: DataFrame, by: list[str]) -> DataFrame:
    """The same from all raw outcomes: union first, frontier after."""
    return frontier(grids.select(*by, "x", "y").distinct(), by)


def merge_tree(frontiers: DataFrame, levels: list[list[str]]) -> DataFrame:
    """Merges level by level, each level's keys a part of the level's before."""
    for keys in levels:
        frontiers = frontier(frontiers, keys)
    return frontiers
