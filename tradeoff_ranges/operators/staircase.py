"""Array kernels on staircases; all values are exact 64-bit integers."""

from __future__ import annotations

from bisect import bisect_left
from dataclasses import dataclass
from itertools import islice

import numpy as np

from ..model import Bounds


#: Mean points of a frontier from which merging arrays beats merging lists.
LARGE = 96


@dataclass
class Frontiers:
    """The frontiers of positions 1..n of one dataset, end to end (a compact array form)."""

    at: np.ndarray  # n + 1 offsets
    x: np.ndarray
    y: np.ndarray
    weight: np.ndarray  # grids that each position stands for
    own_cover: np.ndarray  # sum of the covers of those grids
    bounds: Bounds

    @property
    def n(self) -> int:
        return len(self.at) - 1

    def __getitem__(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        return self.x[self.at[i] : self.at[i + 1]], self.y[self.at[i] : self.at[i + 1]]

    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.at, self.x, self.y, self.weight, self.own_cover))


def cover(x: np.ndarray, y: np.ndarray, b: Bounds) -> int:
    return int(((b.x - x) * (np.concatenate([[b.y], y[:-1]]) - y)).sum()) if len(x) else 0


def merge(ax, ay, bx, by) -> tuple[np.ndarray, np.ndarray]:
    """Frontier of two frontiers, by (x, y) order so that equal x keep the lower y."""
    x, y = np.concatenate([ax, bx]), np.concatenate([ay, by])
    order = np.lexsort((y, x))
    x, y = x[order], y[order]
    low = np.minimum.accumulate(y)
    keep = np.ones(len(y), bool)
    keep[1:] = low[1:] < low[:-1]
    return x[keep], y[keep]


def distance(ax, ay, bx, by, b: Bounds) -> int:
    return 2 * cover(*merge(ax, ay, bx, by), b) - cover(ax, ay, b) - cover(bx, by, b)


def distance_sweep(ax, ay, bx, by, b: Bounds) -> int:
    """One pass over the breakpoints of both: gap of the heights times the step."""
    xs = np.union1d(ax, bx)
    height = lambda x, y: np.concatenate([[b.y], y])[np.searchsorted(x, xs, "right")]
    return int((np.abs(height(ax, ay) - height(bx, by)) * np.diff(np.append(xs, b.x))).sum())


def of_rows(pos: np.ndarray, x: np.ndarray, y: np.ndarray, n: int, bounds: Bounds, weight=None, own_cover=None) -> Frontiers:
    order = np.lexsort((x, pos))
    pos, x, y = pos[order], x[order].astype(np.int64), y[order].astype(np.int64)
    at = np.searchsorted(pos, np.arange(1, n + 2))
    f = Frontiers(at, x, y, np.ones(n, np.int64) if weight is None else weight, np.zeros(n, np.int64), bounds)
    f.own_cover = np.array([cover(*f[i], bounds) for i in range(n)], np.int64) if own_cover is None else own_cover
    return f


def heights(f: Frontiers, xs: np.ndarray) -> np.ndarray:
    """n x len(xs): the least y at or left of each x; the bound where there is none."""
    out = np.empty((f.n, len(xs)), np.int64)
    for i in range(f.n):
        x, y = f[i]
        out[i] = np.concatenate([[f.bounds.y], y])[np.searchsorted(x, xs, "right")]
    return out


def column_by_heights(h: np.ndarray, steps: np.ndarray, f: Frontiers, i: int) -> np.ndarray:
    """Loss of ranges j..i for all j <= i (0-based): running minima of heights, leftwards."""
    low = np.minimum.accumulate(h[i::-1], axis=0)
    merged = ((f.bounds.y - low) @ steps)[::-1]
    return _members(f, i) * merged - _owned(f, i)


def _members(f: Frontiers, i: int) -> np.ndarray:
    return np.cumsum(f.weight[i::-1])[::-1]


def _owned(f: Frontiers, i: int) -> np.ndarray:
    return np.cumsum(f.own_cover[i::-1])[::-1]


def _add_point(xs: list[int], ys: list[int], x: int, y: int, b: Bounds) -> int:
    """Puts a point into a staircase (sorted lists); returns by how much its cover grows."""
    s = bisect_left(xs, x)
    height = ys[s - 1] if s else b.y
    if (ys[s] if s < len(xs) and xs[s] == x else height) <= y:
        return 0
    gain, at, e = 0, x, s
    while e < len(xs) and ys[e] >= y:  # the points that it dominates
        gain += (xs[e] - at) * (height - y)
        at, height = xs[e], ys[e]
        e += 1
    gain += ((xs[e] if e < len(xs) else b.x) - at) * (height - y)
    xs[s:e], ys[s:e] = [x], [y]
    return gain


def covers_leftwards(f: Frontiers, i: int, rows: tuple[list, list, list] | None = None):
    """Cover of the merged frontier of j..i for j = i, i - 1, .. 0. Small frontiers are merged
    point by point into lists, large ones as arrays."""
    if len(f.x) > LARGE * f.n:
        x, y = f[i]
        yield cover(x, y, f.bounds)
        for j in range(i - 1, -1, -1):
            x, y = merge(x, y, *f[j])
            yield cover(x, y, f.bounds)
        return
    at, px, py = rows or (f.at.tolist(), f.x.tolist(), f.y.tolist())
    xs: list[int] = []
    ys: list[int] = []
    area = 0
    for j in range(i, -1, -1):
        for k in range(at[j], at[j + 1]):
            area += _add_point(xs, ys, px[k], py[k], f.bounds)
        yield area


def changed_covers(f: Frontiers, ends: list[int], before: np.ndarray | None = None):
    """For ascending ends i: i, the first start from which covers are new, these covers, merges.

    Between neighbouring ends only the starts near the end change: once the merged frontier
    of j..i covers no more than that of j..i - 1, the new grid adds nothing to it, nor to
    any longer one. So a column is the one before it, but for its last part. ``before``:
    the covers of the ranges that end right before the first end, if they are known."""
    rows, whole = (f.at.tolist(), f.x.tolist(), f.y.tolist()), before
    for i in ends:
        old = whole.tolist() if whole is not None and len(whole) == i else None
        found = []
        for j, area in zip(range(i, -1, -1), covers_leftwards(f, i, rows), strict=True):
            if old is not None and j < i and old[j] == area:
                break
            found.append(area)
        part, first = np.array(found[::-1], np.int64), i + 1 - len(found)
        whole = part if first == 0 else np.concatenate([whole[:first], part])
        yield i, first, part, min(len(found), i)


def losses(f: Frontiers, i: int, covers: np.ndarray) -> np.ndarray:
    """Losses of the ranges that end at i, from their covers: the last len(covers) starts."""
    return _members(f, i)[i + 1 - len(covers) :] * covers - _owned(f, i)[i + 1 - len(covers) :]


def column_by_merging(f: Frontiers, i: int, recursion: str = "cover", first: int = 0) -> tuple[np.ndarray, int]:
    """The same by carrying one merged frontier leftwards. ``shift`` adds, at each step, the
    shift of the representative once for every grid held and the new grid's own distance;
    ``cover`` multiplies the merged cover. Also the number of merges."""
    covers = np.fromiter(islice(covers_leftwards(f, i), i + 1 - first), np.int64, i + 1 - first)[::-1]
    if recursion == "cover":
        return losses(f, i, covers), i - first
    weight, own = f.weight[first : i + 1], f.own_cover[first : i + 1]
    held = _members(f, i)[first + 1 :]  # grids that each start after the first finds merged
    new = weight * covers - own
    shift = held * (covers[:-1] - covers[1:])
    return np.cumsum(np.append(shift, 0)[::-1] + new[::-1])[::-1], i - first


def loss_from_scratch(f: Frontiers, j: int, i: int, loss: str = "sum"):
    """By definition: merge all members, add the distance of each to the result."""
    x, y = f[j]
    for k in range(j + 1, i + 1):
        x, y = merge(x, y, *f[k])
    total = sum(distance_sweep(x, y, *f[k], f.bounds) for k in range(j, i + 1))
    return total if loss == "sum" else total / (i - j + 1)


def distortion(f: Frontiers, cuts: list[int]) -> tuple[float, int]:
    """Mean distance to the range's merged frontier relative to the position's own g."""
    total, defined, lo = 0.0, 0, 0
    for hi in cuts:
        x, y = f[lo]
        for k in range(lo + 1, hi):
            x, y = merge(x, y, *f[k])
        whole = cover(x, y, f.bounds)
        for k in range(lo, hi):
            own = cover(*f[k], f.bounds)
            if whole == own or own > 1:
                total += (whole - own) / max(1, own - 1)
                defined += 1
        lo = hi
    return total / max(1, defined), f.n - defined
