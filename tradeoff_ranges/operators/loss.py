"""How much is lost when neighbouring grids share one frontier: the loss of every range."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import MAX_BROADCAST_BYTES, Bounds
from . import staircase as sc
from .distance import cover_area, distance
from .frontier import frontier

COLUMN_SCHEMA = "i long, loss array<long>, merges long"
#: New columns up to which the driver computes them itself.
FEW_COLUMNS = 64


def local_frontiers(frontiers: DataFrame, bounds: Bounds) -> sc.Frontiers:
    """The frontiers of one dataset (pos, x, y) as arrays on the driver, size checked first."""
    n, rows = frontiers.agg(F.max("pos"), F.count("*")).first()
    n = int(n or 0)
    check_size(rows)
    bounds.check(max(1, n))
    t = frontiers.select("pos", "x", "y").toArrow()
    return sc.of_rows(*(t.column(k).to_numpy() for k in range(3)), n, bounds)


def check_size(rows: int) -> None:
    """Frontier points that are to be held by one process: refused beyond the broadcast limit."""
    if rows * 24 > MAX_BROADCAST_BYTES:
        raise ValueError("too many frontier points for one task: use approx_ranges with fewer candidates, which collapses them to segments first")


def _balanced(ends: list[int], parts: int) -> list[list[int]]:
    """Ends by task, in runs of neighbours of about the same number of starts in total."""
    total, out, so_far = sum(e + 1 for e in ends), [], 0
    for e in ends:
        part = min(parts - 1, so_far * parts // total)
        if not out or part != out[-1][0]:
            out.append((part, []))
        out[-1][1].append(e)
        so_far += e + 1
    return [own for _, own in out]


def _tasks(spark, ends: list[int], parts: int | None) -> DataFrame:
    tasks = _balanced(ends, parts or spark.sparkContext.defaultParallelism)
    return spark.createDataFrame(list(enumerate(tasks)), "k int, task array<int>").repartitionByRange(len(tasks), "k").select("task")


def loss_columns(spark, f: sc.Frontiers, recursion: str = "cover", kernel: str = "carried", ends: list[int] | None = None, parts: int | None = None) -> DataFrame:
    """One row per range end i (1-based): loss of ranges 1..i, 2..i, .., i..i.

    The frontiers are broadcast, tasks own runs of ends with even work, nothing is shuffled.
    ``kernel``: ``carried`` (a growing frontier, only as far as the column before differs),
    ``merging`` (one growing frontier to the first position), ``heights`` (running minima) or
    ``scratch`` (every range merged anew, the baseline)."""
    check_size(len(f.x))
    xs = np.unique(f.x)
    if kernel == "heights" and f.n * len(xs) * 8 > MAX_BROADCAST_BYTES:
        raise ValueError("too many heights for one task")
    held = spark.sparkContext.broadcast((f, xs))

    def columns(f, xs, task):
        if kernel == "carried" and recursion == "cover":
            whole = None
            for i, first, part, merges in sc.changed_covers(f, task):
                whole = part if first == 0 else np.concatenate([whole[:first], part])
                yield i, sc.losses(f, i, whole), merges
        elif kernel == "heights":
            h, steps = sc.heights(f, xs), np.diff(np.append(xs, f.bounds.x))
            for i in task:
                yield i, sc.column_by_heights(h, steps, f, i), i
        elif kernel == "scratch":
            for i in task:
                yield i, np.array([sc.loss_from_scratch(f, j, i) for j in range(i + 1)]), i * (i + 1) // 2
        else:
            for i in task:
                yield i, *sc.column_by_merging(f, i, recursion)

    def run(batches):
        for batch in batches:
            for task in batch.column(0).to_pylist():
                for i, column, merges in columns(*held.value, task):
                    yield pa.RecordBatch.from_arrays([pa.array([i + 1]), pa.array([column], pa.list_(pa.int64())), pa.array([merges])], ["i", "loss", "merges"])

    return _tasks(spark, list(range(f.n)) if ends is None else sorted(e - 1 for e in ends), parts).mapInArrow(run, COLUMN_SCHEMA)


def _fill(L: np.ndarray, f: sc.Frontiers, changes) -> int:
    """Columns of L from changed covers in order of their ends; returns the merges."""
    merges, covers = 0, None
    members, owned = np.concatenate([[0], np.cumsum(f.weight)]), np.concatenate([[0], np.cumsum(f.own_cover)])
    for i, first, part, n in changes:
        if first and covers is None:  # the column before is already in L
            covers = (L[:i, i - 1] + owned[i] - owned[:i]) // (members[i] - members[:i])
        covers = part if first == 0 else np.concatenate([covers[:first], part])
        L[: i + 1, i] = (members[i + 1] - members[: i + 1]) * covers - (owned[i + 1] - owned[: i + 1])
        merges += n
    return merges


def matrix_here(f: sc.Frontiers) -> np.ndarray:
    """The loss matrix in this process."""
    L = np.zeros((f.n, f.n), np.int64, "F")
    _fill(L, f, sc.changed_covers(f, list(range(f.n))))
    return L


def matrix(spark, f: sc.Frontiers, L: np.ndarray | None = None, first: int = 0, parts: int | None = None) -> tuple[np.ndarray, int]:
    """The loss matrix on the driver, and the merges it took. What tasks send are the covers
    that change from column to column, far fewer than the matrix has entries; the rest is
    filled in here. ``L``: known columns below ``first``, of at least f.n rows and columns,
    from which the others are computed and into which they go."""
    check_size(len(f.x))
    if L is None:
        check_square(f.n)
        L = np.zeros((f.n, f.n), np.int64, "F")
    before = None
    if first and f.n - first <= FEW_COLUMNS:
        members, owned = np.cumsum(f.weight[first - 1 :: -1])[::-1], np.cumsum(f.own_cover[first - 1 :: -1])[::-1]
        before = (L[:first, first - 1] + owned) // members
    return L, _fill(L, f, changes(spark, f, first, before, parts))


def check_square(n: int) -> None:
    """Positions whose ranges are all to be weighed by the driver: refused beyond about 11,000."""
    if n * n * 8 > 4 * MAX_BROADCAST_BYTES:
        raise ValueError("matrix too large for the driver: use optimal_ranges_layers or approx_ranges")


def changes(spark, f: sc.Frontiers, first: int = 0, before: np.ndarray | None = None, parts: int | None = None):
    """``changed_covers`` of all ends from ``first`` on, in order, made in tasks; of few ends
    here. ``before``: the covers of the ranges that end right before the first."""
    check_size(len(f.x))
    if first and f.n - first <= FEW_COLUMNS:  # a job would take longer
        return sc.changed_covers(f, list(range(first, f.n)), before)
    held = spark.sparkContext.broadcast(f)

    def run(batches):
        for batch in batches:
            for task in batch.column(0).to_pylist():
                found = list(sc.changed_covers(held.value, task))
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in found]), pa.array([r[1] for r in found]), pa.array([r[2] for r in found], pa.list_(pa.int64())), pa.array([r[3] for r in found])], ["i", "first", "covers", "merges"])

    got = _tasks(spark, list(range(first, f.n)), parts).mapInArrow(run, "i long, first long, covers array<long>, merges long").toArrow().sort_by("i")
    return zip(got.column("i").to_pylist(), got.column("first").to_pylist(), (c.values.to_numpy() for c in got.column("covers")), got.column("merges").to_pylist(), strict=True)


class Columns:
    """A growing loss matrix, held as the covers by which each column differs from the one
    before: far fewer than it has entries. States share it: each sees its own columns, and
    only the state that sees all of them may add to them; others get a copy."""

    def __init__(self, first: list[int] | None = None, covers: list[np.ndarray] | None = None):
        self.first, self.covers = first or [], covers or []

    def grown(self, old: int) -> "Columns":
        return self if len(self.covers) == old else Columns(self.first[:old], self.covers[:old])

    def add(self, found) -> int:
        """Takes the next columns from ``changes``; returns the merges."""
        merges = 0
        for _, first, part, n in found:
            self.first.append(first)
            self.covers.append(part)
            merges += n
        return merges

    def column(self, i: int) -> np.ndarray:
        """Covers of the ranges that end at i, by start: its own, then those of earlier columns."""
        out, missing = np.zeros(i + 1, np.int64), i + 1
        while missing:
            first = self.first[i]
            if first < missing:
                out[first:missing] = self.covers[i][: missing - first]
                missing = first
            i -= 1
        return out

    def bands(self, f: sc.Frontiers, first: int = 0, lo: int = 0, hi: int | None = None, width: int = 128):
        """Neighbouring ends of lo..hi from ``first`` on, ``width`` at a time, and the losses of
        their ranges, one row an end; ends and starts count from lo."""
        hi = f.n if hi is None else hi
        members, owned = np.concatenate([[0], np.cumsum(f.weight)]), np.concatenate([[0], np.cumsum(f.own_cover)])
        whole = np.zeros(hi, np.int64)
        for a in range(lo + first, hi, width):
            ends = np.arange(a, min(a + width, hi))
            losses = np.zeros((len(ends), ends[-1] + 1 - lo), np.int64)
            for row, i in enumerate(ends.tolist()):
                if i == lo + first:
                    whole[: i + 1] = self.column(i)
                else:
                    whole[self.first[i] : i + 1] = self.covers[i]
                losses[row, : i + 1 - lo] = (members[i + 1] - members[lo : i + 1]) * whole[lo : i + 1] - (owned[i + 1] - owned[lo : i + 1])
            yield ends - lo, losses

    def matrix(self, f: sc.Frontiers) -> np.ndarray:
        """All entries at once."""
        L = np.zeros((f.n, f.n), np.int64, "F")
        for ends, losses in self.bands(f):
            L[: losses.shape[1], ends] = losses.T
        return L

    def rebased(self, f: sc.Frontiers, bounds: Bounds) -> tuple["Columns", sc.Frontiers]:
        """``rebased`` without the matrix. A start whose cover is that of the column before has
        the same merged frontier there, so it grows by as much."""
        grows, low_x, low_y, larger = _growth(f, bounds)
        covers = []
        for i in range(f.n):
            a = self.first[i]
            x, y = (np.minimum.accumulate(v[a : i + 1][::-1])[::-1] for v in (low_x, low_y))
            covers.append(self.covers[i] + grows(x, y))
        return Columns(self.first[: f.n], covers), larger


def _growth(f: sc.Frontiers, bounds: Bounds):
    """By how much a cover of least x and y grows with the bounds, those of all frontiers, and
    the frontiers under the new bounds."""
    dx, dy = bounds.x - f.bounds.x, bounds.y - f.bounds.y
    low_x, low_y = f.x[f.at[:-1]], f.y[f.at[1:] - 1]
    grows = lambda x, y: dy * (f.bounds.x - x) + dx * (bounds.y - y)
    if (f.weight > 1).any():
        raise ValueError("segments don't know the least x and y of each grid: collapse anew")
    bounds.check(f.n)
    return grows, low_x, low_y, sc.Frontiers(f.at, f.x, f.y, f.weight, f.own_cover + f.weight * grows(low_x, low_y), bounds)


def rebased(L: np.ndarray, f: sc.Frontiers, bounds: Bounds) -> tuple[np.ndarray, sc.Frontiers]:
    """Matrix and frontiers under larger bounds, without a merge: a cover grows by what its
    least x and y say, and those of a range are the least of its members."""
    grows, low_x, low_y, larger = _growth(f, bounds)
    own = larger.own_cover - f.own_cover
    out, owned, members = np.zeros_like(L, order="F"), np.concatenate([[0], np.cumsum(own)]), np.concatenate([[0], np.cumsum(f.weight)])
    for i in range(f.n):
        x, y = (np.minimum.accumulate(v[i::-1])[::-1] for v in (low_x, low_y))
        out[: i + 1, i] = L[: i + 1, i] + (members[i + 1] - members[: i + 1]) * grows(x, y) - (owned[i + 1] - owned[: i + 1])
    return out, larger


def long_form(columns: DataFrame) -> DataFrame:
    """j, i, loss."""
    return columns.select("i", F.posexplode("loss").alias("k", "loss")).select((F.col("k") + 1).cast("long").alias("j"), "i", "loss")


def as_matrix(columns: DataFrame, n: int) -> np.ndarray:
    """L[j, i], 0-based, on the driver; refused above the broadcast limit."""
    check_square(n)
    out = np.zeros((n, n), np.int64)
    t = columns.select("i", "loss").toArrow()
    flat, i = t.column(1).combine_chunks(), t.column(0).to_numpy()
    values, ends = flat.flatten().to_numpy(), np.concatenate([[0], np.cumsum(flat.value_lengths().to_numpy())])
    for k, at in enumerate(i):
        out[:at, at - 1] = values[ends[k] : ends[k + 1]]
    return out


def ranges(frontiers: DataFrame) -> DataFrame:
    """j, i of every range of positions; n rows squared, for the naive forms."""
    pos = frontiers.select("pos").distinct()
    return pos.select(F.col("pos").alias("j")).join(pos.select(F.col("pos").alias("i")), F.col("j") <= F.col("i"))


def loss_matrix_naive(frontiers: DataFrame, bounds: Bounds) -> DataFrame:
    """j, i, n_members, cover, loss: every range merged on its own (the baseline)."""
    members = ranges(frontiers).join(frontiers.select("pos", "x", "y"), F.col("pos").between(F.col("j"), F.col("i")))
    merged = cover_area(frontier(members, ["j", "i"]), bounds, ["j", "i"]).select("j", "i", "cover")
    own = cover_area(frontiers, bounds, ["pos"]).select("pos", F.col("cover").alias("own"))
    owned = ranges(frontiers).join(own, F.col("pos").between(F.col("j"), F.col("i"))).groupBy("j", "i").agg(F.sum("own").alias("owned"), F.count("*").alias("n_members"))
    return merged.join(owned, ["j", "i"]).select("j", "i", "n_members", "cover", (F.col("n_members") * F.col("cover") - F.col("owned")).alias("loss"))


def range_loss_direct(frontiers: DataFrame, bounds: Bounds, chosen: DataFrame, loss: str = "sum") -> DataFrame:
    """j, i, loss of chosen ranges by definition: distances of all members to the merged frontier."""
    members = chosen.select("j", "i").join(frontiers.select("pos", "x", "y"), F.col("pos").between(F.col("j"), F.col("i")))
    merged = frontier(members, ["j", "i"])
    each = members.select("j", "i", "pos").distinct().join(merged, ["j", "i"])
    dist = distance(each, members, bounds, ["j", "i", "pos"])
    return dist.groupBy("j", "i").agg({"sum": F.sum, "mean": F.avg}[loss]("dist").alias("loss"))


def check_superadditive(columns: DataFrame) -> DataFrame:
    """Counts triples j <= s < i whose parts lose more than the whole: 0 for the sum loss."""
    m = long_form(columns)
    whole = m.select(F.col("j").alias("a"), F.col("i").alias("b"), F.col("loss").alias("whole"))
    left = m.select(F.col("j").alias("a"), F.col("i").alias("s"), F.col("loss").alias("left"))
    right = m.select((F.col("j") - 1).alias("s"), F.col("i").alias("b"), F.col("loss").alias("right"))
    both = left.join(right, "s").join(whole, ["a", "b"])
    return both.agg(F.count("*").alias("n_triples"), F.sum((F.col("left") + F.col("right") > F.col("whole")).cast("long")).alias("n_violations"))
