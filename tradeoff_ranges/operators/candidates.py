"""The scalable heuristic: only the m most promising cuts, and segments between them.

Everything that grows with n stays in DataFrames: neighbour distances are joins, the top m
a bounded sort, segments one aggregation. What reaches the driver are m cuts and m segment
frontiers; the dynamic program then runs on m segments instead of n positions.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from ..model import Bounds
from ..storage import saved
from . import staircase as sc
from .distance import adjacent_distance, cover_area
from .dp import Solution, optimal_ranges
from .frontier import frontier
from .loss import check_size, loss_columns, matrix


def ranked_candidates(frontiers: DataFrame, bounds: Bounds, m: int, n: int) -> DataFrame:
    """cand_idx, pos, dist: the m - 1 largest neighbour distances (ties: first position) and n.
    Larger m only adds candidates."""
    top = adjacent_distance(frontiers, bounds).select("pos", "dist").orderBy(F.desc("dist"), "pos").limit(max(0, min(m, n) - 1))
    spark = frontiers.sparkSession
    last = spark.range(1).select(F.lit(n).cast("long").alias("pos"), F.lit(None).cast("long").alias("dist"))
    return top.unionByName(last).withColumn("cand_idx", F.row_number().over(Window.orderBy("pos")))


def candidate_cuts(frontiers: DataFrame, bounds: Bounds, m: int, n: int) -> list[int]:
    return sorted(r["pos"] for r in ranked_candidates(frontiers, bounds, m, n).select("pos").collect())


def segment_map(spark, cuts: list[int], n: int) -> DataFrame:
    """pos, seg: seg k holds the positions after cut k - 1 up to cut k."""
    held = np.asarray(cuts, np.int64)

    def run(batches):
        for batch in batches:
            pos = batch.column(0).to_numpy()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.searchsorted(held, pos) + 1)], ["pos", "seg"])

    return spark.range(1, n + 1).toDF("pos").mapInArrow(run, "pos long, seg long")


def collapse(frontiers: DataFrame, bounds: Bounds, cuts: list[int], n: int) -> sc.Frontiers:
    """The segments between candidate cuts as weighted frontiers, on the driver (m of them)."""
    spark = frontiers.sparkSession
    placed = frontiers.select("pos", "x", "y").join(segment_map(spark, cuts, n), "pos")
    segments = saved(frontier(placed, ["seg"]), "segments")
    check_size(segments.count())
    merged = segments.toArrow()
    owned = cover_area(placed, bounds, ["seg", "pos"]).groupBy("seg").agg(F.sum("cover").alias("owned"), F.count("*").alias("members")).orderBy("seg").toArrow()
    bounds.check(n)
    return sc.of_rows(*(merged.column(k).to_numpy() for k in ("seg", "x", "y")), len(cuts), bounds, owned.column("members").to_numpy().astype(np.int64), owned.column("owned").to_numpy().astype(np.int64))


def _expanded(s: Solution, cuts: list[int], m: int) -> Solution:
    s.extra = {"m": m, "cuts": [cuts[k - 1] for k in s.cuts()]}
    return s


def approx_ranges(frontiers: DataFrame, bounds: Bounds, b: int, m: int | None = None, n: int | None = None, cuts: list[int] | None = None, mode: str = "segments", L: np.ndarray | None = None) -> Solution:
    """Ranges that end at candidate cuts only; ``extra['cuts']`` are positions.

    ``segments`` collapses first; ``running`` carries a running loss over all positions up to
    each candidate; ``matrix`` reads a known matrix. All three return the same."""
    n = n or int(frontiers.agg(F.max("pos")).first()[0])
    cuts = cuts or candidate_cuts(frontiers, bounds, m, n)
    spark = frontiers.sparkSession
    if mode == "segments":
        f = collapse(frontiers, bounds, cuts, n)
        small, _ = matrix(spark, f)
    else:
        if mode == "running":
            from .loss import local_frontiers

            columns = loss_columns(spark, local_frontiers(frontiers, bounds), ends=cuts).select("i", "loss").toArrow().sort_by("i")
            by_end = (loss.values.to_numpy() for loss in columns.column(1))
        else:
            by_end = (L[:i, i - 1] for i in cuts)
        starts = np.concatenate([[0], cuts[:-1]]).astype(np.int64)
        small = np.zeros((len(cuts), len(cuts)), np.int64)
        for e, column in enumerate(by_end):
            small[: e + 1, e] = column[starts[: e + 1]]
    return _expanded(optimal_ranges(small, b), cuts, len(cuts))


def range_of(pos: int, cuts: list[int]) -> int:
    return bisect_left(cuts, pos) + 1


def suggest_m(n: int, curve: list[tuple[float, float]], target: float) -> int:
    """The least m whose rate m / n reached the target ratio on a measured curve."""
    good = [rate for rate, ratio in sorted(curve) if ratio >= target]
    return max(1, int(np.ceil((good[0] if good else 1.0) * n)))
