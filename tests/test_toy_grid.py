"""The hand-checked 4 x 4 example."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from coverage_rewriter.plans import search as S
from coverage_rewriter.plans.domain import attribute_bounds, axes
from coverage_rewriter.plans.estimate import BatchScanEstimator, GridEstimator, SampleMatrixEstimator, ScanEstimator
from coverage_rewriter.plans.grid import coarsen, cumulative_grid_df, grid_histogram
from coverage_rewriter.plans.model import CoverageConstraint as K
from coverage_rewriter.plans.model import CoverageQuery, RelaxablePredicate
from coverage_rewriter.plans.rewrite import explain_rewrite, rewrite_for_coverage

TOTALS = [[2, 3, 4, 4], [3, 5, 6, 6], [4, 6, 7, 7], [4, 6, 8, 8]]  # by y, then x
FS = [[1, 2, 2, 2], [1, 2, 2, 2], [2, 3, 3, 3], [2, 3, 4, 4]]


@pytest.fixture(scope="module")
def query(toy):
    return CoverageQuery(toy, [RelaxablePredicate("x", "<", 10.0), RelaxablePredicate("y", "<", 10.0)], "s")


@pytest.fixture(scope="module")
def counter(query):
    return GridEstimator(query, [K("f", 0)], axes(query, 4))


def test_bounds_and_thresholds(query):
    assert attribute_bounds(query) == [18.0, 18.0]
    assert [a.thresholds() for a in axes(query, 4)] == [[10.0, 12.0, 14.0, 16.0]] * 2


def test_grid(counter, query):
    assert (counter.grid.total.T == np.array(TOTALS)).all()
    assert (counter.grid.counts[0].T == np.array(FS)).all()
    counter.grid.assert_monotone()
    cells = cumulative_grid_df(counter.histogram, [4, 4], 1).collect()
    assert {(r.b1, r.b2): (r.total, r.n1) for r in cells} == {
        (x, y): (TOTALS[y][x], FS[y][x]) for x in range(4) for y in range(4)
    }


def test_estimators_agree(query, counter, toy):
    ax, ks = axes(query, 4), [K("f", 0)]
    others = [ScanEstimator(query, ks, ax), BatchScanEstimator(query, ks, ax), SampleMatrixEstimator(query, ks, ax, toy, 11)]
    for cell in [(0, 0), (1, 2), (3, 3), (3, 0)]:
        assert {tuple(map(str, e(cell))) for e in others} == {tuple(map(str, counter(cell)))}
    assert others[1].jobs == 1


@pytest.mark.parametrize("k, cell, size", [(2, (1, 0), 3), (3, (1, 2), 6), (1, (0, 0), 2)])
def test_answers(query, k, cell, size):
    for method in ("exhaustive", "baseline", "pruned", "stepwise"):
        r = rewrite_for_coverage(query, [K("f", k)], bins=4, method=method)
        assert (r.cell, r.total) == (cell, size), method
        assert r.dataframe().count() == size


def test_constants_relaxation_and_trace(query):
    r = rewrite_for_coverage(query, [K("f", 3)], bins=4)
    assert (r.constants, r.relaxation, r.verified) == ([12.0, 14.0], 2.0, True)
    rows = {(x.kind, x.item): (x.before, x.after) for x in explain_rewrite(r).collect()}
    assert rows["predicate", "y <"] == (10.0, 14.0) and rows["constraint", "f"] == (1.0, 3.0)


def test_locks_and_no_solution(counter):
    counts = S._Counts(counter, [K("f", 3)], "cardinality")
    diag = S.prune_diagonal(counts.ok, (4, 4))
    assert (diag.locks, diag.dead) == ([(2, 2)], [(1, 1)])
    lines = S.prune_dimensional(counts.ok, (4, 4))
    assert set(lines.locks) == {(1, 2), (2, 2), (3, 2), (1, 3)}
    assert set(lines.dead) == {(0, 3), (1, 1), (2, 1), (3, 1), (3, 0), (0, 2)}


def test_ties_and_objectives(query):
    both = [K("f", 2), K("m", 2)]
    for method in ("exhaustive", "baseline", "pruned", "stepwise"):
        assert rewrite_for_coverage(query, both, bins=4, method=method).cell == (0, 2)
    near = rewrite_for_coverage(query, both, bins=4, objective="distance")
    assert (near.cell, near.total) == ((1, 1), 5)


def test_infeasible(query, toy):
    assert rewrite_for_coverage(query, [K("f", 5)], bins=4).status == "grid_infeasible"
    assert rewrite_for_coverage(query, [K("f", 6)], bins=4).status == "data_infeasible"
    wide = rewrite_for_coverage(query, [K("f", 5)], bins=4, corner="open")
    assert wide.cell is not None and wide.counts == (5,) and wide.total == 10
    assert wide.dataframe().where(F.col("x").isNull()).count() == 0


def test_coarser_level_is_exact(query, counter):
    halved = coarsen(counter.histogram, 2, 1).where("b1 < 2 and b2 < 2")
    direct = grid_histogram(query, [K("f", 0)], axes(query, 2))
    assert {tuple(r) for r in halved.collect()} == {tuple(r) for r in direct.collect()}
