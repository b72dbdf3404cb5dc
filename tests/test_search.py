"""Random monotone grids: every method, order and rule finds the exhaustive answer."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from coverage_rewriter.plans import search as S
from coverage_rewriter.plans.grid import CumulativeGrid
from coverage_rewriter.plans.measures import probe_bound
from coverage_rewriter.plans.model import CoverageConstraint as K


def make(seed, d, m, odd=0):
    r = np.random.default_rng(seed)
    shape = ((1 << m) + odd,) * d
    first = r.integers(0, 3, shape) * (r.random(shape) < 0.3)
    part = r.binomial(first, 0.3)
    for axis in range(d):
        first, part = first.cumsum(axis), part.cumsum(axis)
    return CumulativeGrid(first, [part])


def counter(grid):
    return lambda c: (int(grid.total[c]), tuple(int(a[c]) for a in grid.counts))


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([(1, 4), (2, 3), (2, 4), (3, 2), (3, 3), (4, 2)]), st.integers(0, 1), st.floats(0, 1.1))
def test_methods_agree(seed, size, odd, share):
    d, m = size
    grid = make(seed, d, m, odd)
    grid.assert_monotone()
    ks = [K("f", int(grid.counts[0].max() * share))]
    for objective in ("cardinality", "distance"):
        want = S.search_exhaustive(grid, ks, objective).cell
        args = (counter(grid), grid.total.shape, ks)
        found = [
            S.search_baseline(*args, objective=objective),
            S.search_baseline(*args, order="l1", objective=objective),
            S.search_pruned(*args, objective=objective),
            S.search_pruned(*args, objective=objective, infer=True),
            S.search_pruned(*args, objective=objective, use=("diagonal",)),
            S.search_pruned(*args, objective=objective, use=("dimensional",), mode="full_lines"),
        ]
        found += [S.search_stepwise(*args, objective=objective, carry=c, warm=w) for c in (True, False) for w in (True, False)]
        assert {f.cell for f in found} == {want}


@settings(max_examples=30, deadline=None)
@given(st.integers(0, 10_000))
def test_corners_only_space_agrees(seed):
    grid = make(seed, 2, 4)
    ks = [K("f", int(grid.counts[0].max() // 2))]
    small, S.MASK_CELLS = S.MASK_CELLS, 0
    try:
        found = S.search_pruned(counter(grid), grid.total.shape, ks).cell, S.search_baseline(counter(grid), grid.total.shape, ks).cell
    finally:
        S.MASK_CELLS = small
    assert set(found) == {S.search_exhaustive(grid, ks).cell}


def test_refinement_visits_fewer_cells_than_one_pruned_walk():
    ahead = 0
    for seed in range(20):
        grid = make(seed, 2, 5)
        ks = [K("f", int(grid.counts[0].max() // 3))]
        a, b = (f(counter(grid), grid.total.shape, ks).stats.visited for f in (S.search_stepwise, S.search_pruned))
        ahead += a < b
    assert ahead >= 18


def test_probe_counts_stay_within_bounds():
    for seed in range(20):
        grid = make(seed, 2, 5)
        counts = S._Counts(counter(grid), [K("f", int(grid.counts[0].max() // 3))], "cardinality")
        S.prune_diagonal(counts.ok, grid.total.shape)
        assert counts.fresh <= probe_bound("diagonal", 32, 2)
        before = counts.fresh
        S.prune_dimensional(counts.ok, grid.total.shape)
        assert counts.fresh - before <= probe_bound("dimensional", 32, 2)


def test_frontier_is_an_antichain_of_minimal_cells():
    grid = make(4, 2, 4)
    ks = [K("f", int(grid.counts[0].max() // 2))]
    front = S.minimal_frontier(grid, ks)
    ok = {tuple(map(int, c)) for c in np.argwhere(grid.feasible(ks))}
    assert set(front) == {c for c in ok if not any(o != c and S.in_downset(o, c) for o in ok)}


def test_more_bins_never_grow_the_answer():
    grid = make(8, 2, 5)
    ks = [K("f", int(grid.counts[0].max() // 2))]
    sizes = [S.search_exhaustive(grid.coarse(1 << s), ks).total for s in range(4)]
    sizes = [s for s in sizes if s is not None]
    assert sizes == sorted(sizes)


def test_visit_orders():
    for kind in ("l2", "l1", "linf"):
        cells = list(S.cell_order(kind, (4, 3)))
        assert len(cells) == len(set(cells)) == 12
        keys = [S.order_key(kind)(c) for c in cells]
        assert keys == sorted(keys)
    with pytest.raises(ValueError):
        S.order_key("spiral")
