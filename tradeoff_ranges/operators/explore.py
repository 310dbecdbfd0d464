"""Interactive refinement: a kept state from which more values, fewer or more ranges, one
range alone or changed grids are answered without starting over."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Bounds
from . import staircase as sc
from .dp import Solution, optimal_ranges_bands
from .loss import Columns, changes, check_size, check_square, local_frontiers


@dataclass
class State:
    frontiers: DataFrame  # pos, x, y
    bounds: Bounds
    f: sc.Frontiers
    columns: Columns
    solution: Solution
    version: int = 0
    merges: int = 0  # those that the last step took

    @property
    def L(self) -> np.ndarray:
        return self.columns.matrix(self.f)

    def solved(self, b: int, **how) -> Solution:
        return optimal_ranges_bands(lambda first: self.columns.bands(self.f, first), self.f.n, b, **how)


def build(frontiers: DataFrame, bounds: Bounds, b: int, prune: str | None = None) -> State:
    f, columns = local_frontiers(frontiers, bounds), Columns()
    check_square(f.n)
    merges = columns.add(changes(frontiers.sparkSession, f))
    state = State(frontiers, bounds, f, columns, Solution([], []), merges=merges)
    state.solution = state.solved(b, prune=prune)
    return state


def extended(state: State, before: Solution, first: int) -> State:
    """The state with layers whose entries from position ``first`` (0-based) are computed anew,
    those of earlier ones kept."""
    state.solution = state.solved(len(before.cost), state=before, first=first)
    state.solution.b, state.solution.exact = before.b, before.exact
    return state


def _points(frontiers: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """pos, x, y of few rows on the driver, size checked first."""
    check_size(frontiers.count())
    t = frontiers.select("pos", "x", "y").toArrow()
    return tuple(t.column(k).to_numpy() for k in range(3))


def enlarge(state: State, bounds: Bounds) -> State:
    """The state under larger bounds: losses are rebased, no frontier is merged anew."""
    if bounds == state.bounds:
        return state
    columns, f = state.columns.rebased(state.f, bounds)
    larger = State(state.frontiers, bounds, f, columns, Solution([], []), state.version)
    return extended(larger, state.solution, 0)


def _within(state: State, x: np.ndarray, y: np.ndarray) -> State:
    """The state under bounds that hold these outcomes as well."""
    return enlarge(state, Bounds(max(state.bounds.x, int(x.max(initial=0)) + 1), max(state.bounds.y, int(y.max(initial=0)) + 1)))


def extend_domain(state: State, frontiers: DataFrame) -> State:
    """More values of t at the end: only the new frontiers are read, only new columns and new
    entries of the layers computed. New outcomes beyond the bounds enlarge them."""
    old = state.f.n
    pos, x, y = _points(frontiers.where(F.col("pos") > old))
    if not len(pos):
        return state
    state = _within(state, x, y)
    n, f = int(pos.max()), state.f
    new = sc.of_rows(pos - old, x, y, n - old, state.bounds)
    f = sc.Frontiers(np.concatenate([f.at[:-1], f.at[-1] + new.at]), *(np.concatenate([getattr(f, k), getattr(new, k)]) for k in ("x", "y", "weight", "own_cover")), state.bounds)
    state.bounds.check(n)
    before, columns = state.columns.column(old - 1), state.columns.grown(old)
    merges = columns.add(changes(frontiers.sparkSession, f, old, before))
    return extended(State(frontiers, state.bounds, f, columns, state.solution, state.version + 1, merges), state.solution, old)


def set_ranges(state: State, b: int, prune: str | None = None) -> State:
    """Fewer ranges read a kept layer; more ranges add layers to those that are there."""
    if b <= len(state.solution.cost):
        s = Solution(state.solution.cost, state.solution.prev, state.solution.visited, b, state.solution.exact)
    else:
        s = state.solved(b, prune=prune, state=state.solution)
    return State(state.frontiers, state.bounds, state.f, state.columns, s, state.version)


def drill_down(state: State, range_id: int, b: int) -> tuple[Solution, list[int]]:
    """One range cut into b ranges of its own, from its part of the matrix; cuts as positions."""
    cuts = state.solution.cuts()
    lo, hi = (0 if range_id == 1 else cuts[range_id - 2]), cuts[range_id - 1]
    s = optimal_ranges_bands(lambda first: state.columns.bands(state.f, first, lo, hi), hi - lo, b)
    return s, [lo + c for c in s.cuts()]


def refresh_loss(state: State, frontiers: DataFrame, changed: list[int]) -> State:
    """Changed frontiers at some positions: columns from the first of them on, layers too.
    Outcomes beyond the bounds enlarge them."""
    first = min(changed) - 1
    _, x, y = _points(frontiers.where(F.col("pos").isin(sorted(changed))))
    state = _within(state, x, y)
    f = local_frontiers(frontiers, state.bounds)
    columns = state.columns.grown(first)
    before = columns.column(first - 1) if first else None
    merges = columns.add(changes(frontiers.sparkSession, f, first, before))
    return extended(State(frontiers, state.bounds, f, columns, state.solution, state.version + 1, merges), state.solution, first)
