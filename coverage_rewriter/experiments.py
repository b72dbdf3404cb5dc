"""The experiments as tables: methods, bins, thresholds, datasets, constraint sets, samples.

One histogram per workload at the finest grid serves all runs; coarser grids are exact
views of it. Each experiment gives its answers and its costs; the registered queries are the
answers (``ANSWERS``), which do not depend on the machine, and one table of costs.
``python -m coverage_rewriter.experiments SF_DIR...`` prints them all; with several folders
the last table compares them."""

from __future__ import annotations

import sys
import time
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans import sampling
from .plans import search as S
from .plans.domain import axes
from .plans.estimate import GridEstimator
from .plans.grid import CumulativeGrid
from .plans.measures import relaxation_degree
from .plans.model import CoverageConstraint, raised
from .plans.rewrite import rewrite_for_coverage
from .workloads import WORKLOADS, winner_sql

SCHEMA = (
    "workload string, method string, bins int, percent int, cell string, total long, relaxation double, prune_cells int, "
    "search_cells int, visited int, estimations int, prune_ms double, search_ms double, total_ms double"
)
FINEST = {1: 128, 2: 128, 3: 64, 4: 32}


class Prepared:
    """A workload's grid at the finest bins, and the query's own counts."""

    def __init__(self, spark: SparkSession, sf: str, name: str, values: list | None = None):
        w = WORKLOADS[name]
        self.name, self.query = name, w.query(spark, sf)
        self.bins = FINEST[self.query.d]
        self.values = values or [w.value]
        self.grid = GridEstimator(self.query, [CoverageConstraint(v, 0) for v in self.values], axes(self.query, self.bins)).grid
        origin = (0,) * self.query.d
        self.before, self.counts = int(self.grid.total[origin]), [int(c[origin]) for c in self.grid.counts]

    def at(self, bins: int) -> CumulativeGrid:
        return self.grid.coarse(self.bins // bins)

    def run(self, method: str, bins: int, percent: int = 25, constraints: list[CoverageConstraint] | None = None) -> tuple:
        grid = self.at(bins)
        ks = constraints or [CoverageConstraint(self.values[0], raised(self.counts[0], percent))]
        walks = {"baseline": S.search_baseline, "pruned": S.search_pruned, "stepwise": S.search_stepwise}
        if method == "exhaustive":
            found = S.search_exhaustive(grid, ks)
        else:
            found = walks[method](lambda c: (int(grid.total[c]), tuple(int(a[c]) for a in grid.counts)), grid.shape, ks)
        s = found.stats
        degree = None if found.total is None else relaxation_degree(self.before, found.total)
        return (
            self.name, method, bins, percent, str(found.cell), found.total, None if degree is None else round(degree, 6), s.prune_cells,
            s.search_cells, s.visited, s.estimations, round(s.prune_seconds * 1e3, 3), round(s.search_seconds * 1e3, 3), round(s.seconds * 1e3, 3),
        )


def _bins(most: int, least: int = 4) -> list[int]:
    return [1 << m for m in range(least.bit_length() - 1, most.bit_length())]


def methods(spark: SparkSession, sf: str) -> DataFrame:
    """Three methods over the number of bins, four conditions; the mixed variant beside."""
    rows = []
    for name in ("w4", "w4x"):
        made = Prepared(spark, sf, name)
        rows += [made.run(m, n) for n in _bins(32, 2) for m in ("baseline", "pruned", "stepwise")]
    return spark.createDataFrame(rows, SCHEMA)


def bins(spark: SparkSession, sf: str) -> DataFrame:
    """The stepwise walk over dimensions and bins (time, its split, relaxation)."""
    rows = []
    for name in ("w2", "w3", "w4"):
        made = Prepared(spark, sf, name)
        rows += [made.run("stepwise", n) for n in _bins(made.bins)]
    return spark.createDataFrame(rows, SCHEMA)


def thresholds(spark: SparkSession, sf: str) -> DataFrame:
    """Growing thresholds at 32 bins."""
    rows = []
    for name in ("w2", "w3", "w4"):
        made = Prepared(spark, sf, name)
        rows += [made.run("stepwise", 32, p) for p in (25, 33, 50, 66)]
    return spark.createDataFrame(rows, SCHEMA)


def datasets(spark: SparkSession, sf: str) -> DataFrame:
    """A large and a small dataset, over bins and thresholds."""
    rows = []
    for name in ("w2", "w3", "f2", "f3"):
        made = Prepared(spark, sf, name)
        rows += [made.run("stepwise", n) for n in _bins(made.bins)] + [made.run("stepwise", 32, p) for p in (33, 50, 66)]
    return spark.createDataFrame(rows, SCHEMA)


def constraint_sets(spark: SparkSession, sf: str) -> DataFrame:
    """One constraint; one more that it implies; one more that binds."""
    made = Prepared(spark, sf, "w2", ["R", "N"])
    first = CoverageConstraint("R", raised(made.counts[0], 25))
    rows = []
    for percent, second in ((0, raised(made.counts[1], 0)), (45, raised(made.counts[1], 45))):
        rows.append((percent, made.run("stepwise", 32, constraints=[first, CoverageConstraint("N", second)])))
    alone = Prepared(spark, sf, "w2").run("stepwise", 32)
    labelled = [("one", *alone[1:]), ("implied", *rows[0][1][1:]), ("binding", *rows[1][1][1:])]
    return spark.createDataFrame(labelled, SCHEMA)


def selective(spark: SparkSession, sf: str) -> DataFrame:
    """Higher selectivity, heavy tails, a rare language, joins and dates at 8 and 32 bins."""
    rows = []
    for name in ("w9", "e2", "d2", "j2", "x13"):
        made = Prepared(spark, sf, name)
        rows += [made.run(m, n) for n in (8, 32) for m in ("baseline", "pruned", "stepwise")]
    return spark.createDataFrame(rows, SCHEMA)


def samples(spark: SparkSession, sf: str) -> DataFrame:
    """Answers from samples of growing size, and what they are worth on the whole table."""
    w = WORKLOADS["w2"]
    query = w.query(spark, sf)
    k = w.constraint(query)
    n = query.base.count()
    rows = []
    for size in (600, 2400, 9604, 16588):
        sample = sampling.uniform_sample(query.base, size, rows=n).persist()
        result = rewrite_for_coverage(query, [k], sample=sample, population=n)
        if result.cell is not None:
            rows.append((size, str(result.cell), result.total, result.counts[0], k.at_least, result.verified))
        sample.unpersist()
    return spark.createDataFrame(rows, "sample int, cell string, total long, covered long, at_least long, holds boolean")


def estimation(spark: SparkSession, sf: str) -> DataFrame:
    """Rewriting as it runs on a sample: every candidate's counts are estimated from it
    inside the measured time, over methods and bins; the sample is drawn before."""
    rows = []
    for name in ("w2", "w3", "w4", "f2", "f3"):
        w = WORKLOADS[name]
        query = w.query(spark, sf)
        n, k = query.base.count(), w.constraint(query)
        began = time.perf_counter()
        sample = sampling.uniform_sample(query.base, sampling.sample_size(0.01, 0.95), rows=n).persist()
        size, drawn = sample.count(), time.perf_counter() - began
        for bins_ in (4, 16, 32):
            for method in ("baseline", "pruned", "stepwise"):
                began = time.perf_counter()
                found = rewrite_for_coverage(query, [k], bins=bins_, method=method, sample=sample, population=n, verify=False)
                rows.append((name, method, bins_, n, size, str(found.cell), found.stats.estimations, drawn, time.perf_counter() - began))
        sample.unpersist()
    return spark.createDataFrame(
        rows, "workload string, method string, bins int, rows long, sample long, cell string, estimations int, draw_seconds double, seconds double"
    )


def sizes(spark: SparkSession, folders: list[str]) -> DataFrame:
    """Dataset size: per folder the histogram's scan against the search on it, exact and from
    a sample, at 32 bins."""
    rows = []
    for sf in folders:
        for name in ("w2", "w3"):
            w = WORKLOADS[name]
            query = w.query(spark, sf)
            n, k = query.base.count(), w.constraint(query)
            began = time.perf_counter()
            exact = rewrite_for_coverage(query, [k], bins=32)
            whole = time.perf_counter() - began
            sample = sampling.uniform_sample(query.base, sampling.sample_size(0.01, 0.95), rows=n).persist()
            sample.count()
            began = time.perf_counter()
            rewrite_for_coverage(query, [k], bins=32, sample=sample, population=n, verify=False)
            sampled = time.perf_counter() - began
            sample.unpersist()
            rows.append((sf.rstrip("/").rsplit("/", 1)[-1], name, n, str(exact.cell), exact.relaxation, exact.stats.seconds, whole, sampled))
    return spark.createDataFrame(
        rows, "dataset string, workload string, rows long, cell string, relaxation double, search_seconds double, exact_seconds double, sampled_seconds double"
    )


EXPERIMENTS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "experiment_methods": methods,
    "experiment_bins": bins,
    "experiment_thresholds": thresholds,
    "experiment_datasets": datasets,
    "experiment_constraint_sets": constraint_sets,
    "experiment_selective": selective,
    "experiment_samples": samples,
    "experiment_estimation": estimation,
}

_ANSWER = ["workload", "method", "bins", "percent", "cell", "total", "relaxation"]
_THREE = ("baseline", "pruned", "stepwise")


def _answer_sql(label: str, w, methods_, bins_: int, percent: int = 25, shown: int | None = None, **sets) -> str:
    """Rows of ``_ANSWER`` for one workload, by full enumeration."""
    cell = " || ', ' || ".join(f"b{j + 1}" for j in range(len(w.axes)))
    listed = ", ".join(f"'{m}'" for m in methods_)
    return (
        f"SELECT '{label}' AS workload, method, {bins_}::INTEGER AS bins, {percent if shown is None else shown}::INTEGER AS percent, "
        f"coalesce('(' || {cell} || ')', 'None') AS cell, total, relaxation "
        f"FROM (SELECT unnest([{listed}]) AS method) LEFT JOIN ({winner_sql(w, bins_, percent, **sets)}) ON true"
    )


def _answers_sql() -> dict[str, str]:
    some = lambda *runs: " UNION ALL ".join(f"({r})" for r in runs)
    one = ("stepwise",)
    finest = lambda n: FINEST[len(WORKLOADS[n].axes)]
    of = lambda n, m, b, p=25: _answer_sql(n, WORKLOADS[n], m, b, p)
    w2, own = WORKLOADS["w2"], "((SELECT n{} FROM origin) * {} + 99) // 100"
    pair = lambda p: {"values": ["'R'", "'N'"], "bounds": [own.format(1, 125), own.format(2, p)]}
    return {
        "experiment_methods": some(*(of(n, _THREE, b) for n in ("w4", "w4x") for b in _bins(32, 2))),
        "experiment_bins": some(*(of(n, one, b) for n in ("w2", "w3", "w4") for b in _bins(finest(n)))),
        "experiment_thresholds": some(*(of(n, one, 32, p) for n in ("w2", "w3", "w4") for p in (25, 33, 50, 66))),
        "experiment_datasets": some(
            *(of(n, one, b) for n in ("w2", "w3", "f2", "f3") for b in _bins(finest(n))), *(of(n, one, 32, p) for n in ("w2", "w3", "f2", "f3") for p in (33, 50, 66))
        ),
        "experiment_constraint_sets": some(
            of("w2", one, 32).replace("'w2'", "'one'"), _answer_sql("implied", w2, one, 32, **pair(100)), _answer_sql("binding", w2, one, 32, **pair(145))
        ),
        "experiment_selective": some(*(of(n, _THREE, b) for n in ("w9", "e2", "d2", "j2", "x13") for b in (8, 32))),
    }


#: Registered queries: the answers with their SQL, and the costs of all runs.
ANSWERS: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {
    name: (lambda spark, sf, f=EXPERIMENTS[name]: f(spark, sf).select(*_ANSWER), sql) for name, sql in _answers_sql().items()
}


def costs(spark: SparkSession, sf: str) -> DataFrame:
    """Cells visited, estimations and times of all runs."""
    parts = [EXPERIMENTS[n](spark, sf).withColumn("experiment", F.lit(n)) for n in ANSWERS]
    return reduce(DataFrame.unionByName, parts)


def main(folders: list[str]) -> None:
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name, run in EXPERIMENTS.items():
        print(f"\n{name}")
        print(run(spark, folders[-1]).toPandas().to_string(index=False))
    print("\nexperiment_sizes")
    print(sizes(spark, folders).toPandas().to_string(index=False))


if __name__ == "__main__":
    main(sys.argv[1:])
