"""Accuracy and cost measures of a rewriting and of a search."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .grid import CumulativeGrid
from .model import CoverageConstraint, CoverageQuery
from .search import Found


def relaxation_degree(before: int, after: int) -> float | None:
    """Relative growth of the result; None for an empty query."""
    return None if before == 0 else (after - before) / before


def rewrite_distance(start: list[float], constants: list[float], kind: str = "raw", steps: list[float] | None = None) -> float:
    """Euclidean distance of constants: ``raw``, in ``index`` steps, or ``normalised`` to
    each axis' full span (``steps`` then holds the spans)."""
    scale = [1.0] * len(start) if kind == "raw" else [s or 1.0 for s in steps or []]
    return math.sqrt(sum(((b - a) / s) ** 2 for a, b, s in zip(start, constants, scale)))


def coverage_report(query: CoverageQuery, constraints: list[CoverageConstraint], rewritten: DataFrame) -> DataFrame:
    """Per constraint: its bound, counts before and after, and the slack of both."""
    spark = query.base.sparkSession
    _, old = query.counts(constraints)
    _, new = query.counts(constraints, rewritten)
    rows = [(str(c.value), c.at_least, a, b, a - c.at_least, b - c.at_least) for c, a, b in zip(constraints, old, new)]
    return spark.createDataFrame(rows, "value string, at_least long, before long, after long, slack_before long, slack_after long")


def selectivity(query: CoverageQuery) -> float | None:
    row = query.base.agg(F.count(F.lit(1))).first()[0]
    return query.original().count() / row if row else None


def grid_error(estimate: CumulativeGrid, exact: CumulativeGrid, population: int) -> tuple[float, float]:
    """Largest and mean absolute error of the cells' sizes, as shares of the table."""
    gap = np.abs(estimate.total - exact.total) / population
    return float(gap.max()), float(gap.mean())


def probe_bound(rule: str, n: int, d: int) -> int:
    """Most probes of a pruning rule: a binary search with the outcome "none" takes up to
    log2 n + 1."""
    each = math.ceil(math.log2(n)) + 1 if n > 1 else 1
    return each if rule == "diagonal" else d * n * each


def methods_agree(found: list[Found]) -> bool:
    return len({f.cell for f in found}) <= 1


class SparkCost:
    """Jobs and tasks that a block of code ran, from the status tracker."""

    def __init__(self, spark):
        self.context = spark.sparkContext
        self.group = f"cost-{id(self)}"

    def __enter__(self) -> SparkCost:
        self.context.setJobGroup(self.group, "measured")
        return self

    def __exit__(self, *_) -> None:
        tracker = self.context.statusTracker()
        ids = tracker.getJobIdsForGroup(self.group)
        self.jobs = len(ids)
        infos = [tracker.getStageInfo(s) for j in ids for s in (tracker.getJobInfo(j).stageIds if tracker.getJobInfo(j) else [])]
        self.stages = sum(1 for i in infos if i)
        self.tasks = sum(i.numTasks for i in infos if i)
        self.context.setLocalProperty("spark.jobGroup.id", None)
