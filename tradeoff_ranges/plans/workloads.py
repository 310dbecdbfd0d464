"""The experiments: how time, work, loss, distortion and ratio move with n, b and m.

Every workload returns rows of one schema. ``visited`` counts the cuts that a program tried, or
the merges that tasks made for a matrix: work that doesn't depend on the machine. Seconds are
taken after a first job, so Spark's start is not in them. Sequences of any n come from order
numbers."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Bounds, with_positions
from ..operators import baselines as bl
from ..operators import candidates as ca
from ..operators import dp
from ..operators import explore as ex
from ..operators import loss as lo
from ..operators import staircase as sc
from ..operators.frontier import frontier, frontiers_by_task
from ..sources import grids as sources
from ..storage import saved

SCHEMA = "workload string, variant string, ds string, n int, b int, m int, seconds double, visited long, loss double, delta double, epsilon double"
COLUMNS = [c.split()[0] for c in SCHEMA.split(", ")]


def row(workload, variant, ds="", n=0, b=0, m=0, seconds=0.0, visited=0, loss=0.0, delta=0.0, epsilon=0.0):
    return (workload, variant, ds, n, b, m, round(float(seconds), 4), int(visited), float(loss), round(float(delta), 6), round(float(epsilon), 6))


def warm(spark: SparkSession) -> None:
    """Starts Python workers, so that no timing holds it."""
    f = sc.of_rows(np.array([1, 2, 3]), np.array([1, 2, 3]), np.array([3, 2, 1]), 3, Bounds(4, 4))
    lo.matrix(spark, f)


def timed(f: Callable):
    began = time.perf_counter()
    out = f()
    return out, time.perf_counter() - began


def sequence(spark: SparkSession, sf_dir: str, n: int, kind: str = "independent", law: str = "none") -> tuple[DataFrame, Bounds]:
    """Frontiers (ds, pos, x, y) of n even blocks that hold all order numbers; where the table
    has fewer orders than n, every order is a block."""
    f, bounds = families(spark, sf_dir, [min(n, sources.orders_span(spark, sf_dir))], (kind,), (law,))
    f = saved(with_positions(f).select(F.lit(kind).alias("ds"), "pos", "x", "y"), "frontiers")
    r = bounds.first()
    return f, Bounds(r["bx"], r["by"])


def families(spark: SparkSession, sf_dir: str, sizes, kinds, laws) -> tuple[DataFrame, DataFrame]:
    """Frontiers (ds, t, x, y) of G3 at all sizes, kinds and laws, and their bounds (ds, bx, by).

    Tasks reduce the lines to the frontiers of the finest blocks that all sizes share, once for
    all of them. What a law adds is the same to all outcomes of a t, and clamping keeps their
    order, so frontiers and greatest values before it yield those after it."""
    span = sources.orders_span(spark, sf_dir)
    u1, u2 = sources.deviates()
    lines = sources.table(spark, sf_dir, "lineitem").where("l_orderkey is not null")
    lines = lines.select(sources.common_blocks(sizes, span).alias("o"), u1.alias("u1"), u2.alias("u2"))
    lines = lines.select("o", F.col("u1").alias("x"), *(sources.other_axis(kind).alias(kind) for kind in kinds))
    blocks = saved(frontier(frontiers_by_task(lines, "o", "x", list(kinds)), ["axis", "o"]), "blocks")
    tops = lines.groupBy("o").agg(F.max("x").alias("x"), *(F.max(kind).alias(kind) for kind in kinds))
    tops = tops.select("o", "x", F.inline(F.array(*(F.struct(F.lit(kind).alias("axis"), F.col(kind).alias("y")) for kind in kinds))))

    def at_all_sizes(rows):
        each = F.inline(F.array(*(F.struct(F.lit(n).alias("n"), F.expr(f"o * {n} div {span}").alias("t")) for n in sizes)))
        return rows.select("axis", "x", "y", each)

    def under_all_laws(rows):
        each = F.inline(F.array(*(F.struct(F.lit(law).alias("law"), sources.sequence_value(law, F.col("t")).alias("shift")) for law in laws)))
        rows = rows.select("axis", "n", "t", "x", "y", each)
        x, y = (sources.shifted(F.col(c), F.col("shift")).alias(c) for c in ("x", "y"))
        return rows.select(F.concat_ws(" ", "axis", "law", "n").alias("ds"), "t", x, y)

    f = frontier(under_all_laws(frontier(at_all_sizes(blocks), ["axis", "n", "t"])))
    bounds = under_all_laws(at_all_sizes(tops)).groupBy("ds").agg((F.max("x") + 1).alias("bx"), (F.max("y") + 1).alias("by"))
    return f, bounds


def local(spark, sf_dir, n, kind="independent", law="none") -> tuple[DataFrame, Bounds, sc.Frontiers]:
    f, bounds = sequence(spark, sf_dir, n, kind, law)
    return f, bounds, lo.local_frontiers(f, bounds)


def frame(spark, rows) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


KINDS = ("independent", "correlated", "anticorrelated")


def lengths(spark, sf_dir, sizes) -> list[int]:
    """The sizes that the table can fill: larger ones become the number of its orders, once."""
    span = sources.orders_span(spark, sf_dir)
    return sorted({min(n, span) for n in sizes})


def w1_loss_matrix(spark, sf_dir, sizes=(50, 100), more=(200, 400, 1000, 2000), kinds=KINDS):
    """Loss matrix: the incremental forms at all n, every range from scratch at ``sizes`` only."""
    out = []
    warm(spark)
    for kind in kinds:
        for n in lengths(spark, sf_dir, [*sizes, *more]):
            _, _, f = local(spark, sf_dir, n, kind)
            for kernel in ("scratch", "merging", "heights", "carried"):
                if kernel == "scratch" and n not in sizes:
                    continue
                got, s = timed(lambda f=f, k=kernel: lo.loss_columns(spark, f, kernel=k).agg(F.sum("merges"), F.sum(F.aggregate("loss", F.lit(0).cast("long"), lambda a, x: a + x))).first())
                out.append(row("w1", kernel, kind, f.n, seconds=s, visited=got[0], loss=got[1]))
    return frame(spark, out)


def w2_dp_forms(spark, sf_dir, sizes=(50, 100, 200, 400), scratch=(50,), b=20):
    """Dynamic program: matrix first, recomputed incrementally, recomputed from scratch (at
    the n of ``scratch`` only)."""
    out = []
    warm(spark)
    for n in sizes:
        _, _, f = local(spark, sf_dir, n)
        s, sec = timed(lambda f=f: dp.optimal_ranges(lo.matrix(spark, f)[0], b))
        out.append(row("w2", "matrix", n=f.n, b=b, seconds=sec, visited=s.visited, loss=s.total()))
        for name, amortise in (("online", True), ("online_scratch", False)):
            if amortise or n in scratch:
                s, sec = timed(lambda f=f, a=amortise: dp.optimal_ranges_online(spark, f, b, a))
                out.append(row("w2", name, n=f.n, b=b, seconds=sec, visited=s.visited, loss=s.total()))
    return frame(spark, out)


PROGRAMS = {"full": None, "seed": "seed", "floor": "floor", "blocks": "blocks"}


def _exact(workload, L, b, ds="", kept=None):
    """The optimum, and rows of the unpruned and the pruned programs on a known matrix. ``kept``
    holds solutions of fewer ranges and their seconds, from which the programs go on."""
    out, kept = [], {} if kept is None else kept
    for name, prune in PROGRAMS.items():
        before, spent = kept.get(name, (None, 0.0))
        s, sec = timed(lambda p=prune, before=before: dp.optimal_ranges(L, b, prune=p, state=before))
        kept[name] = s, spent + sec
        out.append(row(workload, name, ds, len(L), b, seconds=spent + sec, visited=s.visited, loss=s.total(), epsilon=1))
    return s.total(), out


def _heuristic(workload, frontiers, bounds, L, b, m, best, ds=""):
    """Rows of the heuristic with m candidates."""
    n, out = len(L), []
    cuts, sec_c = timed(lambda: ca.candidate_cuts(frontiers, bounds, m, n))
    out.append(row(workload, "candidates_only", ds, n, m=m, seconds=sec_c, visited=n - 1))
    for name, how in (("approx", {}), ("approx_matrix", {"mode": "matrix", "L": L})):
        s, sec = timed(lambda how=how: ca.approx_ranges(frontiers, bounds, b, n=n, cuts=cuts, **how))
        out.append(row(workload, name, ds, n, b, len(cuts), sec, s.visited, s.total(), 0, best / s.total() if s.total() else 1))
    return out


def _matrix(workload, spark, f) -> tuple[np.ndarray, tuple]:
    """The matrix, and a row of its seconds and merges."""
    (L, merges), sec = timed(lambda: lo.matrix(spark, f))
    return L, row(workload, "matrix_only", "", f.n, seconds=sec, visited=merges)


def w3_by_n(spark, sf_dir, sizes=(100, 500, 1000, 2000, 5000, 10000), b=20, m=100):
    out = []
    warm(spark)
    for n in lengths(spark, sf_dir, sizes):
        frontiers, bounds, f = local(spark, sf_dir, n)
        L, first = _matrix("w3", spark, f)
        best, rows = _exact("w3", L, b)
        out += [first, *rows] + _heuristic("w3", frontiers, bounds, L, b, min(m, f.n), best)
    return frame(spark, out)


def w4_by_b(spark, sf_dir, n=5000, ranges=(10, 20, 50, 100), m=100):
    warm(spark)
    frontiers, bounds, f = local(spark, sf_dir, n)
    L, first = _matrix("w4", spark, f)
    out, kept = [first], {}
    for b in sorted(ranges):
        best, rows = _exact("w4", L, b, kept=kept)
        out += rows + _heuristic("w4", frontiers, bounds, L, b, min(m, f.n), best)
    return frame(spark, out)


def w5_by_m(spark, sf_dir, n=5000, b=100, cuts=(100, 200, 500, 1000, 2000, 5000)):
    warm(spark)
    frontiers, bounds, f = local(spark, sf_dir, n)
    L, _ = _matrix("w5", spark, f)
    best = dp.optimal_ranges(L, b).total()
    return frame(spark, [r for m in sorted({min(m, f.n) for m in cuts}) for r in _heuristic("w5", frontiers, bounds, L, b, m, best) if r[1].startswith("approx")])


def _one_dataset(pdf: pd.DataFrame, workload: str, b: int, m: int, bx: int, by: int) -> pd.DataFrame:
    n = int(pdf["pos"].max())
    f = sc.of_rows(pdf["pos"].to_numpy(), pdf["x"].to_numpy(), pdf["y"].to_numpy(), n, Bounds(bx, by))
    L = lo.matrix_here(f)
    b, out = min(b, n), []
    for name, prune in PROGRAMS.items():
        s, sec = timed(lambda p=prune: dp.optimal_ranges(L, b, prune=p))
        out.append(row(workload, name, pdf["ds"].iloc[0], n, b, seconds=sec, visited=s.visited, loss=s.total(), delta=sc.distortion(f, s.cuts())[0], epsilon=1))
    best = s.total()
    gaps = [sc.distance(*f[k], *f[k + 1], f.bounds) for k in range(n - 1)]
    cuts = sorted([*(k + 1 for k in sorted(range(n - 1), key=lambda k: (-gaps[k], k))[: min(m, n) - 1]), n])
    small = np.zeros((len(cuts), len(cuts)), np.int64)
    for e, i in enumerate(cuts):
        for k in range(e + 1):
            small[k, e] = L[cuts[k - 1] if k else 0, i - 1]
    if len(cuts) >= b:
        s, sec = timed(lambda: dp.optimal_ranges(small, b))
        ends = [cuts[k - 1] for k in s.cuts()]
        out.append(row(workload, "approx", pdf["ds"].iloc[0], n, b, len(cuts), sec, s.visited, s.total(), sc.distortion(f, ends)[0], best / s.total() if s.total() else 1))
    uniform = bl.uniform_cuts(n, b)
    s = dp.optimal_ranges(L, len(uniform))
    out.append(row(workload, "uniform", pdf["ds"].iloc[0], n, len(uniform), loss=sum(int(L[a, e - 1]) for a, e in zip([0, *uniform], uniform, strict=False)), delta=sc.distortion(f, uniform)[0]))
    out.append(row(workload, "full_same_b", pdf["ds"].iloc[0], n, len(uniform), loss=s.total(), delta=sc.distortion(f, s.cuts())[0]))
    return pd.DataFrame(out, columns=COLUMNS)


def per_dataset(grids: DataFrame, workload: str, b: int, m: int) -> DataFrame:
    """All algorithms on every dataset at once, one dataset a task."""
    bounds = Bounds.of(grids)
    f = with_positions(frontier(grids)).select("ds", "pos", "x", "y")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return _one_dataset(pdf, workload, b, m, bounds.x, bounds.y)

    return f.groupBy("ds").applyInPandas(run, SCHEMA)


def w6_real(spark, sf_dir, b=20, m=100):
    pairs = saved(sources.price_duration_by_pair(spark, sf_dir), "pairs")
    out = per_dataset(pairs, "w6_pairs", b, m)
    for unit in ("day", "hour"):
        types = saved(sources.price_distance(spark, sf_dir, unit, pooled=False), "types")
        out = out.unionByName(per_dataset(types, f"w6_types_{unit}", b, m))
    return out


def _distortions(workload, f, L, rates, ds, others=lambda b: {}):
    """Optimal and uniform ranges at every b / n, and further cut lists of as many ranges."""
    out, parts = [], [bl.uniform_cuts(f.n, max(1, round(f.n * rate / 100))) for rate in rates]
    best = dp.optimal_ranges(L, max(len(u) for u in parts))  # its layers answer for every smaller b
    for rate, uniform in zip(rates, parts, strict=True):
        b = len(uniform)
        for name, cuts in {"optimal": best.cuts(b), "uniform": uniform, **others(b)}.items():
            loss = sum(int(L[a, e - 1]) for a, e in zip([0, *cuts], cuts, strict=False))
            out.append(row(workload, name, f"{ds} b/n={rate}%", f.n, len(cuts), loss=loss, delta=sc.distortion(f, cuts)[0]))
    return out


def _gaps(f: sc.Frontiers) -> np.ndarray:
    return np.array([sc.distance(*f[k], *f[k + 1], f.bounds) for k in range(f.n - 1)], np.int64)


def _largest(gaps: np.ndarray, m: int) -> list[int]:
    """The m - 1 positions before the largest gaps (ties: first position), and the last position."""
    return [*sorted((np.argsort(-gaps, kind="stable")[: m - 1] + 1).tolist()), len(gaps) + 1]


RATES = (10, 20, 30, 40, 50, 60, 70, 80, 90, 100)


def w7_distortion_real(spark, sf_dir, rates=RATES):
    """Against uniform widths, one-goal histograms and the largest frontier distances."""
    out = []
    for name, grids in (("months", sources.price_duration(spark, sf_dir)), ("days", sources.price_distance(spark, sf_dir))):
        g = saved(grids, "grids")
        frontiers, bounds = saved(with_positions(frontier(g)), "frontiers"), Bounds.of(g)
        f = lo.local_frontiers(frontiers, bounds)
        values = {"x": f.x[f.at[:-1]], "y": f.y[f.at[1:] - 1]}  # the best of each goal alone
        gaps = {f"maxdiff_{axis}": np.abs(np.diff(v)) for axis, v in values.items()} | {"maxdiff_frontier": _gaps(f)}
        fitted = {f"voptimal_{axis}": bl.voptimal_layers(v, f.n) for axis, v in values.items()}

        def others(b, gaps=gaps, fitted=fitted):
            return {k: _largest(g, b) for k, g in gaps.items()} | {k: s.cuts(b) for k, s in fitted.items()}

        out += _distortions("w7", f, lo.matrix(spark, f)[0], rates, name, others)
    return frame(spark, out)


def sequences(spark, sf_dir, sizes, kinds=KINDS, laws=("none",)) -> DataFrame:
    """Frontiers of many sequences at once, with the bounds of each: ds, pos, x, y, bx, by."""
    f, bounds = families(spark, sf_dir, lengths(spark, sf_dir, sizes), kinds, laws)
    return saved(with_positions(saved(f, "families")).join(F.broadcast(bounds), "ds").select("ds", "pos", "x", "y", "bx", "by"), "frontiers")


def each_sequence(frontiers: DataFrame, judge: Callable) -> DataFrame:
    """``judge(ds, f, L)`` on every sequence, one a task."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        n = int(pdf["pos"].max())
        f = sc.of_rows(pdf["pos"].to_numpy(), pdf["x"].to_numpy(), pdf["y"].to_numpy(), n, Bounds(int(pdf["bx"].iloc[0]), int(pdf["by"].iloc[0])))
        return pd.DataFrame(judge(pdf["ds"].iloc[0], f, lo.matrix_here(f)), columns=COLUMNS)

    return frontiers.groupBy("ds").applyInPandas(run, SCHEMA)


LAWS_OF_W8 = ("none", "normal", "zipf", "exponential", "normal_shift", "random_shift")


def w8_distortion_synthetic(spark, sf_dir, sizes=(100, 200, 500, 1000), kinds=KINDS, laws=LAWS_OF_W8, rates=RATES):
    def judge(ds, f, L):
        return _distortions("w8", f, L, rates, ds)

    return each_sequence(sequences(spark, sf_dir, sizes, kinds, laws), judge)


def _ratios(ds, f, L, b, rates):
    """Approximation ratio at every m / n that leaves b candidates."""
    out, n = [], f.n
    if n < b:
        return out
    best = dp.optimal_ranges(L, b).total()
    gaps = _gaps(f)
    for rate in rates:
        m = round(n * rate / 100)
        if m >= b:
            ends = np.array(_largest(gaps, m))
            s = dp.optimal_ranges(L[np.ix_(np.concatenate([[0], ends[:-1]]), ends - 1)], b)
            out.append(row("w9", f"m/n={rate}%", ds, n, b, m, visited=s.visited, loss=s.total(), epsilon=best / s.total() if s.total() else 1))
    return out


def w9_ratio(spark, sf_dir, sizes=tuple(range(100, 1001, 100)), kinds=KINDS, b=20, rates=RATES):
    """Approximation ratio by m / n on all three sorts of grids, at every n from b n / m on,
    and its mean over n (rows with n = 0)."""
    found = []
    for rate in rates:  # the least n of a rate is b n / m
        found.append(-(-b * 100 // rate))
    synthetic = sequences(spark, sf_dir, sorted({*found, *sizes}), kinds)
    real = None
    for name, grids in (("months", sources.price_duration(spark, sf_dir)), ("days", sources.price_distance(spark, sf_dir)), ("hours", sources.price_distance(spark, sf_dir, "hour"))):
        g = saved(grids.withColumn("ds", F.lit(name)), "grids")
        bounds = Bounds.of(g)
        part = with_positions(frontier(g)).select("ds", "pos", "x", "y", F.lit(bounds.x).cast("long").alias("bx"), F.lit(bounds.y).cast("long").alias("by"))
        real = part if real is None else real.unionByName(part)
    rows = saved(each_sequence(synthetic.unionByName(real), lambda ds, f, L: _ratios(ds, f, L, b, rates)), "ratios")
    kind = F.element_at(F.split("ds", " "), 1)
    mean = rows.groupBy("workload", "variant", kind.alias("ds"), "b").agg(F.avg("epsilon").alias("epsilon"))
    mean = mean.select("workload", F.concat("variant", F.lit(" mean")).alias("variant"), "ds", F.lit(0).alias("n"), "b", F.lit(0).alias("m"), F.lit(0.0).alias("seconds"), F.lit(0).cast("long").alias("visited"), F.lit(0.0).alias("loss"), F.lit(0.0).alias("delta"), F.round("epsilon", 6).alias("epsilon"))
    return rows.unionByName(mean)


def w10_extend(spark, sf_dir, sizes=(100, 500, 1000, 2000, 5000, 10000), b=20):
    """One more value of t: kept state against a rerun."""
    out = []
    warm(spark)
    for n in lengths(spark, sf_dir, sizes):
        frontiers, bounds = sequence(spark, sf_dir, n)
        count = frontiers.agg(F.max("pos")).first()[0]
        state = ex.build(frontiers.where(F.col("pos") < count), bounds, b)
        kept, s1 = timed(lambda st=state, f=frontiers: ex.extend_domain(st, f))
        anew, s2 = timed(lambda f=frontiers, bd=bounds: ex.build(f, bd, b))
        for name, st, s in (("extend", kept, s1), ("rerun", anew, s2)):
            out.append(row("w10", name, n=count, b=b, seconds=s, visited=st.merges, loss=st.solution.total()))
    return frame(spark, out)


def w11_more_ranges(spark, sf_dir, n=None, ranges=(20, 40, 60, 80, 100)):
    """One more range: layers kept against a rerun on the same matrix. n is 10,000 on a
    cluster and 2,000 on one machine."""
    n = n or (2000 if spark.sparkContext.master.startswith("local") else 10000)
    frontiers, bounds = sequence(spark, sf_dir, n)
    state, out = ex.build(frontiers, bounds, min(ranges)), []
    for b in ranges:
        state = ex.set_ranges(state, b)
        kept, s1 = timed(lambda st=state, b=b: ex.set_ranges(st, b + 1).solution)
        anew, s2 = timed(lambda st=state, b=b: st.solved(b + 1))
        out += [row("w11", "add_layer", n=state.f.n, b=b + 1, seconds=s1, visited=kept.visited - state.solution.visited, loss=kept.total()), row("w11", "rerun", n=state.f.n, b=b + 1, seconds=s2, visited=anew.visited, loss=anew.total())]
    return frame(spark, out)


WORKLOADS = {f.__name__: f for f in (w1_loss_matrix, w2_dp_forms, w3_by_n, w4_by_b, w5_by_m, w6_real, w7_distortion_real, w8_distortion_synthetic, w9_ratio, w10_extend, w11_more_ranges)}
