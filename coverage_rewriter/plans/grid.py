"""One scan to a sparse histogram; prefix sums of it are all candidate queries' counts.

A row enters the result, per axis, at one least index, so counting rows by their vector of
entry indexes holds everything: the counts of a candidate are a sum over the indexes below
it. The scan reads the axes' columns and the sensitive one, filters by the loosest
candidate (which Parquet can prune on), aggregates map-side and shuffles at most one row
per cell and task; nothing that follows reads data again.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import entry_guess, entry_settled, pack_cell, unpack_cell
from .domain import Axis
from .model import CoverageConstraint, CoverageQuery, typed_constant

MAX_DENSE_CELLS = 64_000_000
MAX_DRIVER_CELLS = 4_000_000


def index_names(d: int) -> list[str]:
    return [f"b{j + 1}" for j in range(d)]


def count_names(t: int) -> list[str]:
    return [f"n{i + 1}" for i in range(t)]


def entry_rows(query: CoverageQuery, axes: list[Axis]) -> DataFrame:
    """The base's rows that some candidate accepts, with their entry indexes b1..bd.

    Values, guesses and indexes are columns of three projections: each is computed once,
    and the method that Spark generates stays below the size that the JIT compiler takes."""
    base = query.base
    names = index_names(len(axes))
    values, guesses = [f"v_{n}" for n in names], [f"g_{n}" for n in names]
    for a in axes:
        if not a.open_end:
            # an entry index is opaque to the scan; the loosest candidate in the column's type is not
            kind = base.select(F.expr(a.predicate.expr)).schema[0].dataType
            op, constant = typed_constant(kind, a.predicate.op, a.threshold(a.points - 1))
            base = base.where(F.expr(f"({a.predicate.expr}) {op} {constant}"))
    rows = base.select(F.col(query.sensitive).alias("s"), *[a.predicate.axis(base).alias(v) for a, v in zip(axes, values)])
    # what the loosest candidate takes has an index, so none is left to filter by
    loosest = [F.col(v).isNotNull() if a.open_end else a.predicate.test(F.col(v), a.threshold(a.points - 1)) for a, v in zip(axes, values)]
    rows = rows.where(reduce(lambda x, y: x & y, loosest))
    place = [(F.col(v), a.predicate.op, a.predicate.value, a.step, a.points) for a, v in zip(axes, values)]
    rows = rows.select("s", *values, *[entry_guess(*p).alias(g) for p, g in zip(place, guesses)])
    settled = [entry_settled(v, F.col(g), *rest) for (v, *rest), g in zip(place, guesses)]
    return rows.select("s", *[F.least(i, F.lit(a.points - 1)).cast("int").alias(n) for i, a, n in zip(settled, axes, names)])


def grid_histogram(query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis]) -> DataFrame:
    """(b1..bd, total, n1..nt) of the cells that rows enter at."""
    names = index_names(len(axes))
    bits = max(a.points for a in axes).bit_length()
    rows = entry_rows(query, axes).select("s", pack_cell([F.col(n) for n in names], bits).alias("cell"))
    counted = rows.groupBy("cell").agg(
        F.count(F.lit(1)).alias("total"),
        *[F.count_if(F.col("s") == F.lit(c.value)).alias(n) for c, n in zip(constraints, count_names(len(constraints)))],
    )
    cells = unpack_cell(F.col("cell"), len(axes), bits)
    return counted.select(*[c.alias(n) for c, n in zip(cells, names)], "total", *count_names(len(constraints)))


def coarsen(histogram: DataFrame, d: int, t: int) -> DataFrame:
    """Histogram at half the bins: exact, for a threshold at index a is the one at 2a."""
    names, counts = index_names(d), ["total", *count_names(t)]
    halved = histogram.select(*[F.ceil(F.col(n) / 2).cast("int").alias(n) for n in names], *counts)
    return halved.groupBy(*names).agg(*[F.sum(c).alias(c) for c in counts])


def all_cells(spark, points: list[int]) -> DataFrame:
    """Every cell, generated (a cross product of constant ranges, no data)."""
    total = int(np.prod(points, dtype=object))
    if total > MAX_DENSE_CELLS:
        raise ValueError(f"{total} cells are too many to enumerate")
    ids, out = spark.range(total), []
    below = 1
    for p in reversed(points):
        out.append((F.floor(F.col("id") / below) % p).cast("int"))
        below *= p
    return ids.select(*[c.alias(n) for c, n in zip(reversed(out), index_names(len(points)))])


def cumulative_grid_df(histogram: DataFrame, points: list[int], t: int) -> DataFrame:
    """Counts of every candidate as a DataFrame: a running sum along each axis in turn."""
    names, counts = index_names(len(points)), ["total", *count_names(t)]
    dense = all_cells(histogram.sparkSession, points).join(histogram, names, "left").fillna(0, counts)
    for n in names:
        others = [o for o in names if o != n]
        window = Window.partitionBy(*(others or [F.lit(0)])).orderBy(n).rowsBetween(Window.unboundedPreceding, 0)
        dense = dense.withColumns({c: F.sum(c).over(window) for c in counts})
    return dense.select(*names, *counts)


@dataclass
class CumulativeGrid:
    """All candidates' counts as arrays on the driver: ``total`` and ``counts[i]``."""

    total: np.ndarray
    counts: list[np.ndarray]

    @classmethod
    def from_histogram(cls, histogram: DataFrame, points: list[int], t: int) -> CumulativeGrid:
        """Collects cells, never rows; their number is checked first."""
        cells = int(np.prod(points, dtype=object))
        if cells > MAX_DENSE_CELLS:
            raise ValueError(f"{cells} cells are too many for the driver")
        held = histogram.limit(MAX_DRIVER_CELLS + 1).toPandas()
        if len(held) > MAX_DRIVER_CELLS:
            raise ValueError(f"more than {MAX_DRIVER_CELLS} cells hold rows; use fewer bins or cumulative_grid_df")
        at = tuple(held[n].to_numpy(np.int64) for n in index_names(len(points)))
        arrays = []
        for c in ["total", *count_names(t)]:
            a = np.zeros(points, np.int64)
            np.add.at(a, at, held[c].to_numpy(np.int64))
            for axis in range(len(points)):
                np.cumsum(a, axis=axis, out=a)
            arrays.append(a)
        return cls(arrays[0], arrays[1:])

    @property
    def shape(self) -> tuple[int, ...]:
        return self.total.shape

    def coarse(self, scale: int) -> CumulativeGrid:
        cut = tuple(slice(None, None, scale) for _ in self.shape)
        return CumulativeGrid(self.total[cut], [c[cut] for c in self.counts])

    def feasible(self, constraints: list[CoverageConstraint]) -> np.ndarray:
        ok = np.ones(self.shape, bool)
        for a, c in zip(self.counts, constraints):
            ok &= a >= c.at_least
        return ok

    def assert_monotone(self) -> None:
        for a in [self.total, *self.counts]:
            for axis in range(a.ndim):
                if (np.diff(a, axis=axis) < 0).any():
                    raise AssertionError(f"counts fall along axis {axis}")
