"""Where counts of candidates come from.

``GridEstimator`` (one scan for all cells) is what the engine uses. The others are the
points of comparison: a job per cell, a job per batch of cells, a sample held as a matrix
of entry indexes, and the optimizer's own statistics.
"""

from __future__ import annotations

import re
from functools import reduce
from itertools import islice

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .domain import Axis
from .grid import CumulativeGrid, count_names, entry_rows, grid_histogram, index_names
from .model import CoverageConstraint, CoverageQuery
from .search import cell_order

#: Vectors of entry indexes of a sample that may come to the driver.
MAX_SAMPLE_VECTORS = 2_000_000


class GridEstimator:
    """All cells from one histogram job."""

    def __init__(self, query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis]):
        self.histogram = grid_histogram(query, constraints, axes)
        self.grid = CumulativeGrid.from_histogram(self.histogram, [a.points for a in axes], len(constraints))

    def __call__(self, cell) -> tuple[int, tuple[int, ...]]:
        return int(self.grid.total[cell]), tuple(int(c[cell]) for c in self.grid.counts)


class ScanEstimator:
    """One Spark job per cell: the cost that the grid avoids."""

    def __init__(self, query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis]):
        self.query, self.constraints, self.axes, self.jobs = query, constraints, axes, 0

    def __call__(self, cell) -> tuple[int, tuple[int, ...]]:
        self.jobs += 1
        return self.query.counts(self.constraints, cell_query(self.query, self.axes, cell))


class BatchScanEstimator:
    """Many cells per job, as conditional counts in one aggregate."""

    def __init__(self, query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis], batch: int = 64):
        self.query, self.constraints, self.axes, self.batch, self.jobs = query, constraints, axes, batch, 0
        self.known: dict = {}
        self.nearest = cell_order("l2", tuple(a.points for a in axes))

    def fetch(self, cells: list) -> None:
        rows = entry_rows(self.query, self.axes)
        todo = [c for c in dict.fromkeys(cells) if c not in self.known]
        for at in range(0, len(todo), self.batch):
            part, aggs = todo[at : at + self.batch], []
            for i, cell in enumerate(part):
                inside = reduce(lambda a, b: a & b, [F.col(n) <= c for n, c in zip(index_names(len(cell)), cell)])
                aggs.append(F.count_if(inside).alias(f"t{i}"))
                aggs += [F.count_if(inside & (F.col("s") == F.lit(k.value))).alias(f"c{i}_{j}") for j, k in enumerate(self.constraints)]
            row = rows.agg(*aggs).first()
            self.jobs += 1
            for i, cell in enumerate(part):
                self.known[cell] = (row[f"t{i}"], tuple(row[f"c{i}_{j}"] for j in range(len(self.constraints))))

    def __call__(self, cell) -> tuple[int, tuple[int, ...]]:
        """A miss fetches a whole batch: the cell and the nearest ones not yet known."""
        if cell not in self.known:
            ahead = [c for c in islice(self.nearest, self.batch - 1) if c not in self.known]
            self.fetch([cell, *ahead])
        return self.known[cell]


class SampleMatrixEstimator:
    """A sample's distinct vectors of entry indexes on the driver, each with its counts, which
    are scaled to the table. A sample with too many vectors is counted where it lies.

    The same rows answer for every cell, so estimates are monotone like the counts."""

    def __init__(self, query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis], sample: DataFrame, population: int):
        part = CoverageQuery(sample, query.predicates, query.sensitive)
        size = sample.count()
        self.scale = population / size if size else 0.0
        names, counts = index_names(len(axes)), count_names(len(constraints))
        vectors = entry_rows(part, axes).groupBy(*names).agg(
            F.count(F.lit(1)).alias("total"), *[F.count_if(F.col("s") == F.lit(c.value)).alias(n) for c, n in zip(constraints, counts)]
        )
        held = vectors.limit(MAX_SAMPLE_VECTORS + 1).toPandas()
        self.scan = BatchScanEstimator(part, constraints, axes) if len(held) > MAX_SAMPLE_VECTORS else None
        if self.scan is None:
            self.indexes = held[names].to_numpy(np.int64)
            self.counts = held[["total", *counts]].to_numpy(np.int64)

    def __call__(self, cell) -> tuple[int, tuple[int, ...]]:
        if self.scan is not None:
            total, counts = self.scan(cell)
        else:
            total, *counts = self.counts[(self.indexes <= np.asarray(cell)).all(1)].sum(0).tolist()
        return round(total * self.scale), tuple(round(n * self.scale) for n in counts)


class CatalystStatsEstimator:
    """The optimizer's row counts for each candidate, from plans alone; without column
    statistics of a table they are rough, which is why no method uses them."""

    def __init__(self, query: CoverageQuery, constraints: list[CoverageConstraint], axes: list[Axis]):
        self.query, self.constraints, self.axes = query, constraints, axes

    @staticmethod
    def rows(df: DataFrame) -> int:
        text = df._jdf.queryExecution().stringWithStats()
        found = re.search(r"rowCount=([0-9.E+]+)", text)
        size = re.search(r"sizeInBytes=([0-9.]+) ?([KMGTPE]?i?B)", text)
        if found:
            return round(float(found[1]))
        units = {"B": 1, "KiB": 2**10, "MiB": 2**20, "GiB": 2**30, "TiB": 2**40, "PiB": 2**50, "EiB": 2**60}
        width = sum(f.dataType.defaultSize() if hasattr(f.dataType, "defaultSize") else 8 for f in df.schema) + 8
        return round(float(size[1]) * units.get(size[2], 1) / width) if size else 0

    def __call__(self, cell) -> tuple[int, tuple[int, ...]]:
        df = cell_query(self.query, self.axes, cell)
        return self.rows(df), tuple(self.rows(df.where(F.col(self.query.sensitive) == F.lit(c.value))) for c in self.constraints)


def cell_query(query: CoverageQuery, axes: list[Axis], cell) -> DataFrame:
    """The candidate as a query; at an open end the axis takes every non-null value."""
    base = query.base
    for a, i in zip(axes, cell):
        value = a.predicate.axis(query.base)
        base = base.where(value.isNotNull() if a.open_end and i == a.points - 1 else a.predicate.test(value, a.threshold(i)))
    return base
