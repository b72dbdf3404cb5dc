"""Searches over the candidate grid, all on the driver and free of data access beyond an
estimator's counts.

Four methods find the same cell: the exhaustive one, the baseline walk at growing distance
from the query, the pruned walk that first decides regions by binary searches, and the
stepwise walk that does so on 2, 4, ... bins and carries over what it has learned. The
answer is the least (total, squared index distance, index), or with the ``distance``
objective the least (distance, total, index), among the cells that meet all constraints.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import product

import numpy as np

from .grid import CumulativeGrid
from .model import CoverageConstraint, check

Cell = tuple[int, ...]
Counter = Callable[[Cell], tuple[int, tuple[int, ...]]]

#: Spaces of up to so many cells keep a bit per cell; larger ones keep corners only.
MASK_CELLS = 1 << 24


def in_upset(cell: Cell, corner: Cell) -> bool:
    return all(a >= b for a, b in zip(cell, corner))


def in_downset(cell: Cell, corner: Cell) -> bool:
    return all(a <= b for a, b in zip(cell, corner))


def antichain(cells: list[Cell], upward: bool) -> list[Cell]:
    """The minimal cells (upward) or the maximal ones: corners with the same closure."""
    out: list[Cell] = []
    for c in sorted(set(cells), key=sum, reverse=not upward):
        if not any(in_upset(c, o) if upward else in_downset(c, o) for o in out):
            out.append(c)
    return out


# -- visit orders -----------------------------------------------------------------------


def order_key(kind: str, scale: list[float] | None = None) -> Callable[[Cell], tuple]:
    """Key of a visit order: ``l2`` (squared index distance), ``l1`` diagonals, ``linf``
    shells, ``value`` (distance of the constants; ``scale`` has the axes' steps)."""
    if kind == "l2":
        return lambda c: (sum(i * i for i in c), c)
    if kind == "l1":
        return lambda c: (sum(c), c)
    if kind == "linf":
        return lambda c: (max(c), sum(c), c)
    if kind in ("value", "normalised"):
        if scale is None:
            raise ValueError("this order needs the axes' steps")
        return lambda c: (sum((i * s) ** 2 for i, s in zip(c, scale)), c)
    raise ValueError(f"unknown order: {kind}")


def cell_order(kind: str, shape: tuple[int, ...], scale: list[float] | None = None) -> Iterator[Cell]:
    """All cells at growing distance from the origin, lazily: a heap over a frontier."""
    key = order_key(kind, scale)
    start = (0,) * len(shape)
    heap, seen = [(key(start), start)], {start}
    while heap:
        _, cell = heapq.heappop(heap)
        yield cell
        for j, n in enumerate(shape):
            if cell[j] + 1 < n:
                after = (*cell[:j], cell[j] + 1, *cell[j + 1 :])
                if after not in seen:
                    seen.add(after)
                    heapq.heappush(heap, (key(after), after))


class LiveSpace:
    """Cells still to be looked at; regions go by their corner."""

    def __init__(self, shape: tuple[int, ...]):
        self.shape = shape
        small = int(np.prod(shape, dtype=object)) <= MASK_CELLS
        self.gone = np.zeros(shape, bool) if small else None
        self.up: list[Cell] = []
        self.down: list[Cell] = []
        self.single: set[Cell] = set()

    def drop_up(self, corner: Cell) -> None:
        if self.gone is not None:
            self.gone[tuple(slice(c, None) for c in corner)] = True
        else:
            self.up = antichain([*self.up, corner], True)

    def drop_down(self, corner: Cell) -> None:
        if self.gone is not None:
            self.gone[tuple(slice(None, c + 1) for c in corner)] = True
        else:
            self.down = antichain([*self.down, corner], False)

    def drop(self, cell: Cell) -> None:
        if self.gone is not None:
            self.gone[cell] = True
        else:
            self.single.add(cell)

    def __contains__(self, cell: Cell) -> bool:
        if self.gone is not None:
            return not self.gone[cell]
        return not (cell in self.single or any(in_upset(cell, c) for c in self.up) or any(in_downset(cell, c) for c in self.down))

    def in_order(self, kind: str, scale: list[float] | None = None) -> Iterator[Cell]:
        """Live cells in visit order; what is dropped meanwhile is passed over."""
        if self.gone is None:
            yield from (c for c in cell_order(kind, self.shape, scale) if c in self)
            return
        left = np.argwhere(~self.gone)  # in lexicographic order, which breaks ties
        if not len(left):
            return
        w = left.astype(np.int64)
        if kind == "l2":
            keys = [(w * w).sum(1)]
        elif kind == "l1":
            keys = [w.sum(1)]
        elif kind == "linf":
            keys = [w.sum(1), w.max(1)]
        else:
            keys = [((w * np.asarray(scale if scale is not None else [1.0])) ** 2).sum(1)]
        order = np.lexsort(keys)
        for at in range(0, len(order), 2048):
            part = left[order[at : at + 2048]]
            for row in part[~self.gone[tuple(part.T)]].tolist():
                cell = tuple(row)
                if not self.gone[cell]:
                    yield cell


# -- bookkeeping ------------------------------------------------------------------------


@dataclass
class SearchStats:
    prune_cells: int = 0
    search_cells: int = 0
    constraints: int = 1
    prune_seconds: float = 0.0
    search_seconds: float = 0.0
    space: int = 0
    pruned: int = 0

    @property
    def visited(self) -> int:
        return self.prune_cells + self.search_cells

    @property
    def estimations(self) -> int:
        return self.visited * (1 + self.constraints)

    @property
    def seconds(self) -> float:
        return self.prune_seconds + self.search_seconds

    @property
    def pruned_fraction(self) -> float:
        return self.pruned / self.space if self.space else 0.0


@dataclass
class Found:
    """A search's outcome: the chosen cell (None: no cell meets the constraints)."""

    cell: Cell | None
    total: int | None
    counts: tuple[int, ...] | None
    stats: SearchStats


class _Counts:
    """Memoised counts at one level; ``scale`` maps a level's cell to the finest grid."""

    def __init__(self, counter: Counter, constraints: list[CoverageConstraint], objective: str, scale: int = 1, memo: dict | None = None):
        if objective not in ("cardinality", "distance"):
            raise ValueError("objective must be cardinality or distance")
        self.counter, self.constraints, self.objective, self.scale = counter, constraints, objective, scale
        self.memo = {} if memo is None else memo
        self.fresh = 0
        self.infer: Pruned | None = None

    def __call__(self, cell: Cell) -> tuple[int, tuple[int, ...]]:
        at = tuple(i * self.scale for i in cell)
        if at not in self.memo:
            self.memo[at] = self.counter(at)
            self.fresh += 1
        return self.memo[at]

    def ok(self, cell: Cell) -> bool:
        """Whether the constraints hold; with ``infer``, cells above a locking or below a
        no-solution cell are answered by monotonicity and not counted."""
        if self.infer is None:
            return check(self(cell)[1], self.constraints)
        known = self.infer
        for c in reversed(known.locks):
            if in_upset(cell, c):
                return True
        for c in reversed(known.dead):
            if in_downset(cell, c):
                return False
        good = check(self(cell)[1], self.constraints)
        (known.locks if good else known.dead).append(cell)
        return good

    def rank(self, cell: Cell) -> tuple:
        total, far = self(cell)[0], sum(i * i for i in cell)
        return (total, far, cell) if self.objective == "cardinality" else (far, total, cell)


# -- methods ----------------------------------------------------------------------------


def search_exhaustive(grid: CumulativeGrid, constraints: list[CoverageConstraint], objective: str = "cardinality") -> Found:
    """All cells at once: the definition, and the yardstick of the walks."""
    began = time.perf_counter()
    ok = np.argwhere(grid.feasible(constraints))
    stats = SearchStats(search_cells=grid.total.size, constraints=len(constraints), space=grid.total.size)
    cell = None
    if len(ok):
        total, far = grid.total[tuple(ok.T)], (ok.astype(np.int64) ** 2).sum(1)
        keys = [ok[:, j] for j in range(ok.shape[1] - 1, -1, -1)]
        keys += [far, total] if objective == "cardinality" else [total, far]
        cell = tuple(map(int, ok[np.lexsort(keys)[0]]))
    stats.search_seconds = time.perf_counter() - began
    if cell is None:
        return Found(None, None, None, stats)
    return Found(cell, int(grid.total[cell]), tuple(int(c[cell]) for c in grid.counts), stats)


def _walk(counts: _Counts, space: LiveSpace, best: Cell | None, order: str, scale) -> Cell | None:
    """Visit live cells at growing distance, dropping what monotonicity decides."""
    for cell in space.in_order(order, scale):
        total, _ = counts(cell)
        if counts.ok(cell):
            space.drop_up(cell)
            if best is None or counts.rank(cell) < counts.rank(best):
                best = cell
        else:
            space.drop(cell)
            if best is not None and counts.objective == "cardinality" and total > counts(best)[0]:
                space.drop_up(cell)
    return best


def _found(counts: _Counts, cell: Cell | None, stats: SearchStats) -> Found:
    if cell is None:
        return Found(None, None, None, stats)
    total, each = counts(cell)
    return Found(cell, total, each, stats)


def search_baseline(
    counter: Counter, shape: tuple[int, ...], constraints: list[CoverageConstraint], order: str = "l2",
    objective: str = "cardinality", scale: list[float] | None = None,
) -> Found:
    """Walk outward from the query after a look at the far corner."""
    began = time.perf_counter()
    counts, space = _Counts(counter, constraints, objective), LiveSpace(shape)
    stats = SearchStats(constraints=len(constraints), space=int(np.prod(shape)))
    corner = tuple(n - 1 for n in shape)
    cell = _walk(counts, space, corner, order, scale) if counts.ok(corner) else None
    stats.search_cells, stats.search_seconds = counts.fresh, time.perf_counter() - began
    return _found(counts, cell, stats)


def first_feasible(ok: Callable[[int], bool], n: int, below: int = -1, above: int | None = None) -> int:
    """Least l in 0..n-1 with ok(l) by binary search, n if none. ``below`` is known to
    fail, ``above`` known to hold."""
    lo, hi = below, n if above is None else above
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if ok(mid):
            hi = mid
        else:
            lo = mid
    return hi


@dataclass
class Pruned:
    """Locking cells (they meet the constraints) and no-solution cells (they do not)."""

    locks: list[Cell] = field(default_factory=list)
    dead: list[Cell] = field(default_factory=list)


def _line(ok, n: int, at: Callable[[int], Cell], out: Pruned, bracket: tuple[int, int | None] = (-1, None)) -> int:
    hit = first_feasible(lambda i: ok(at(i)), n, *bracket)
    if hit < n:
        out.locks.append(at(hit))
    if hit > 0:
        out.dead.append(at(hit - 1))
    return hit


def prune_diagonal(ok: Callable[[Cell], bool], shape: tuple[int, ...], warm: dict | None = None) -> Pruned:
    """The first cell of the main diagonal that meets the constraints, and its predecessor."""
    out = Pruned()
    n = min(shape)
    hit = _line(ok, n, lambda i: (i,) * len(shape), out, (warm or {}).get("diagonal", (-1, None)))
    if warm is not None:
        warm["diagonal"] = (2 * (hit - 1) if hit else -1, 2 * hit if hit < n else None)
    return out


def prune_dimensional(
    ok: Callable[[Cell], bool], shape: tuple[int, ...], mode: str = "slice_diagonal", warm: dict | None = None
) -> Pruned:
    """First feasible cell of many lines. ``slice_diagonal``: axis j held at i, the other
    axes moving together (in two dimensions: every row and column). ``full_lines``: every
    line parallel to an axis."""
    out, d = Pruned(), len(shape)
    if d == 1:
        return out
    learned: dict = {}
    if mode == "slice_diagonal":
        for j in range(d):
            n = min(s for k, s in enumerate(shape) if k != j)
            for i in range(shape[j]):
                bracket = (warm or {}).get((j, i), (-1, None))
                hit = _line(ok, n, lambda x, j=j, i=i: tuple(i if k == j else x for k in range(d)), out, bracket)
                learned[j, 2 * i] = (2 * (hit - 1) if hit else -1, 2 * hit if hit < n else None)
    elif mode == "full_lines":
        for j in range(d):
            rest = [range(s) for k, s in enumerate(shape) if k != j]
            for fixed in product(*rest):
                _line(ok, shape[j], lambda x, j=j, f=fixed: (*f[:j], x, *f[j:]), out)
    else:
        raise ValueError("mode must be slice_diagonal or full_lines")
    if warm is not None:
        warm.update(learned)
    return out


def _pruned_walk(
    counts: _Counts, shape: tuple[int, ...], order: str, use: tuple[str, ...], mode: str, stats: SearchStats,
    scale=None, seed: Cell | None = None, known: Pruned | None = None, warm: dict | None = None, infer: bool = False,
) -> tuple[Cell | None, Pruned]:
    began, before = time.perf_counter(), counts.fresh
    found = Pruned(list(known.locks), list(known.dead)) if known else Pruned()
    if infer:
        counts.infer = Pruned(list(found.locks), list(found.dead))
    for rule in use:
        if rule == "diagonal":
            part = prune_diagonal(counts.ok, shape, warm)
        elif rule == "dimensional":
            part = prune_dimensional(counts.ok, shape, mode, warm)
        else:
            raise ValueError(f"unknown pruning rule: {rule}")
        found.locks += part.locks
        found.dead += part.dead
    found = Pruned(antichain(found.locks, True), antichain(found.dead, False))
    counts.infer = None
    space = LiveSpace(shape)
    for c in found.dead:
        space.drop_down(c)
    # locking cells are candidates themselves: they seed the best, only what lies above goes
    best = seed
    for c in found.locks:
        space.drop_up(c)
        if best is None or counts.rank(c) < counts.rank(best):
            best = c
    if space.gone is not None:
        stats.pruned += int(space.gone.sum())
    stats.prune_cells += counts.fresh - before
    stats.prune_seconds += time.perf_counter() - began
    began, before = time.perf_counter(), counts.fresh
    corner = tuple(n - 1 for n in shape)
    if best is None and not counts.ok(corner):
        cell = None
    else:
        cell = _walk(counts, space, best, order, scale)
    stats.search_cells += counts.fresh - before
    stats.search_seconds += time.perf_counter() - began
    return cell, found


def search_pruned(
    counter: Counter, shape: tuple[int, ...], constraints: list[CoverageConstraint], order: str = "l2",
    objective: str = "cardinality", use: tuple[str, ...] = ("diagonal", "dimensional"), mode: str = "slice_diagonal",
    scale: list[float] | None = None, infer: bool = False,
) -> Found:
    """Decide regions by the pruning rules, then walk what is left. ``infer`` lets probes
    be answered from the cells that are decided already."""
    counts = _Counts(counter, constraints, objective)
    stats = SearchStats(constraints=len(constraints), space=int(np.prod(shape)))
    cell, _ = _pruned_walk(counts, shape, order, use, mode, stats, scale, infer=infer)
    return _found(counts, cell, stats)


def search_stepwise(
    counter: Counter, shape: tuple[int, ...], constraints: list[CoverageConstraint], order: str = "l2",
    objective: str = "cardinality", use: tuple[str, ...] = ("diagonal", "dimensional"), mode: str = "slice_diagonal",
    carry: bool = True, warm: bool = True, scale: list[float] | None = None,
) -> Found:
    """Pruned walks on 2, 4, ... bins. A cell at one level is the cell at twice its index
    at the next (the same query), so the best cell, the pruning sets, the counts and the
    binary searches' brackets all carry over, and what the sets decide is not counted
    again (``carry``). Only the last level may answer "none"."""
    inclusive = shape[0] % 2  # one point more than bins
    m = (shape[0] - inclusive).bit_length() - 1
    stats = SearchStats(constraints=len(constraints))
    memo: dict = {}
    best, known, brackets = None, None, {} if warm else None
    counts = None
    for level in range(min(1, m), m + 1):
        points = (1 << level) + inclusive
        if not carry:
            memo, known, best = {}, None, None
            brackets = {} if warm else None
        counts = _Counts(counter, constraints, objective, 1 << (m - level), memo)
        here = (points,) * len(shape)
        stats.space += int(np.prod(here))
        best, found = _pruned_walk(counts, here, order, use, mode, stats, scale, best, known, brackets, carry)
        if level < m:
            double = lambda c: tuple(2 * i for i in c)
            best = double(best) if best is not None else None
            known = Pruned([double(c) for c in found.locks], [double(c) for c in found.dead])
    return _found(counts, best, stats)


def minimal_frontier(grid: CumulativeGrid, constraints: list[CoverageConstraint]) -> list[Cell]:
    """Feasible cells with no feasible cell below: the containment-minimal rewritings."""
    ok = grid.feasible(constraints)
    low = ok.copy()
    for axis in range(ok.ndim):
        shifted = np.zeros_like(ok)
        shifted[tuple(slice(1, None) if a == axis else slice(None) for a in range(ok.ndim))] = ok[
            tuple(slice(None, -1) if a == axis else slice(None) for a in range(ok.ndim))
        ]
        low &= ~shifted
    return [tuple(map(int, c)) for c in np.argwhere(low)]
