"""The whole way from a query and its constraints to the rewritten query and its trace."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import search as S
from .domain import Axis, attribute_bounds, axes
from .estimate import BatchScanEstimator, CatalystStatsEstimator, GridEstimator, SampleMatrixEstimator, ScanEstimator
from .measures import relaxation_degree
from .model import ConstraintRegistry, CoverageConstraint, CoverageQuery, check, raised, typed_constant
from .sampling import SampleCatalog, sample_size, signature, uniform_sample

#: Rows of a sample that is made here: an error of 1 % at a confidence of 95 %.
SAMPLE_ROWS = sample_size(0.01, 0.95)


@dataclass
class RewriteResult:
    """Outcome: ``status`` is ``covered`` (nothing to do), ``sample_covered`` (so says the
    sample, the whole table does not), ``rewritten``, ``grid_infeasible`` (no cell, though
    the data would do) or ``data_infeasible``. ``verified`` tells whether exact counts meet
    the constraints; None if none were taken."""

    query: CoverageQuery
    constraints: list[CoverageConstraint]
    axes: list[Axis]
    status: str
    cell: tuple[int, ...] | None
    before: int
    total: int | None
    counts: tuple[int, ...] | None
    stats: S.SearchStats
    verified: bool | None = None

    @property
    def constants(self) -> list[float] | None:
        return None if self.cell is None else [a.threshold(i) for a, i in zip(self.axes, self.cell)]

    @property
    def relaxation(self) -> float | None:
        return None if self.total is None else relaxation_degree(self.before, self.total)

    @property
    def condition(self) -> str | None:
        """The rewritten selection as SQL, constants in the columns' own types."""
        if self.cell is None:
            return None
        parts = []
        for a, i in zip(self.axes, self.cell):
            p = a.predicate
            if a.open_end and i == a.points - 1:
                parts.append(f"({p.expr}) IS NOT NULL")
                continue
            kind = self.query.base.select(F.expr(p.expr)).schema[0].dataType
            op, constant = typed_constant(kind, p.op, a.threshold(i))
            parts.append(f"({p.expr}) {op} {constant}")
        return " AND ".join(parts)

    def dataframe(self) -> DataFrame | None:
        """The rewritten query, lazily."""
        return None if self.cell is None else self.query.base.where(F.expr(self.condition))

    def row(self) -> DataFrame:
        """The outcome as one row (none without an answer)."""
        spark, d, t = self.query.base.sparkSession, len(self.axes), len(self.constraints)
        schema = ", ".join(
            [*(f"b{j + 1} int" for j in range(d)), "before long", "total long", *(f"n{i + 1} long" for i in range(t)), "relaxation double"]
        )
        if self.cell is None:
            return spark.createDataFrame([], schema)
        degree = None if self.relaxation is None else round(self.relaxation, 6)
        return spark.createDataFrame([(*self.cell, self.before, self.total, *self.counts, degree)], schema)


def rewrite_for_coverage(
    query: CoverageQuery,
    constraints: list[CoverageConstraint] | None = None,
    *,
    increase: dict | None = None,
    bins: int = 32,
    method: str = "stepwise",
    order: str = "l2",
    objective: str = "cardinality",
    corner: str = "literal",
    estimator: str = "grid",
    sample: DataFrame | None = None,
    population: int | None = None,
    samples: SampleCatalog | None = None,
    sample_rows: int = SAMPLE_ROWS,
    tables: tuple[str, ...] = (),
    rules: ConstraintRegistry | None = None,
    verify: bool = True,
    repair: bool = False,
    **options,
) -> RewriteResult:
    """Rewrite ``query`` so that all constraints hold, as small as the grid allows.

    Instead of ``constraints``, ``increase`` maps values to the percentage by which their
    current count is to grow; the counts are the first cell's, so no scan is spent on them.
    With ``rules``, what the system holds for the attribute in ``tables`` is asked as well,
    and may be all that is.

    With ``sample``, or with ``samples`` that keep one of ``sample_rows`` rows per shape of
    query, one sample answers for every cell. Unless ``verify`` is off, exact counts of the
    query and of the answer then replace the estimates, in one scan. ``repair`` goes on to
    the whole table where those fall short: see ``repair_rewrite``; a sample that finds no
    cell, or none to find, is not believed then either."""
    if constraints is not None and increase is not None or constraints is None and increase is None and rules is None:
        raise ValueError("give either constraints or an increase")
    if rules is not None:
        if increase is not None:
            raise ValueError("rules are counts and do not go with an increase")
        constraints = rules.added_to(constraints or [], tables, query.sensitive)
    if sample is None and samples is not None:
        sample = samples.get(signature(query, tables), lambda: uniform_sample(query.base, sample_rows))
    if increase is not None:
        constraints = [CoverageConstraint(v, 0) for v in increase]
    ax = axes(query, bins, corner, attribute_bounds(query))
    shape = tuple(a.points for a in ax)
    if estimator == "grid" and sample is None:
        counter = GridEstimator(query, constraints, ax)
    elif sample is not None:
        counter = SampleMatrixEstimator(query, constraints, ax, sample, population or query.base.count())
    else:
        counter = {"scan": ScanEstimator, "batch": BatchScanEstimator, "catalyst": CatalystStatsEstimator}[estimator](query, constraints, ax)
    before, now = counter((0,) * len(ax))
    if increase is not None:
        counts = now if isinstance(counter, (GridEstimator, ScanEstimator, BatchScanEstimator)) else query.counts(constraints)[1]
        constraints = [CoverageConstraint(v, raised(n, p)) for (v, p), n in zip(increase.items(), counts)]
    exact = isinstance(counter, (GridEstimator, ScanEstimator, BatchScanEstimator))
    if check(now, constraints):
        origin = (0,) * len(ax)
        result = RewriteResult(query, constraints, ax, "covered", origin, before, before, now, S.SearchStats(constraints=len(constraints)))
        if exact or not verify:
            return replace(result, verified=True if exact else None)
        result = verify_rewrite(result)
        if result.verified:
            return result
        if not repair:
            return replace(result, status="sample_covered")
        return repair_rewrite(replace(result, status="rewritten"))
    scale = [a.step for a in ax]
    if order == "normalised":
        scale = [1.0 / a.bins for a in ax]
    if method == "exhaustive":
        if not isinstance(counter, GridEstimator):
            raise ValueError("the exhaustive search needs the grid estimator")
        found = S.search_exhaustive(counter.grid, constraints, objective)
    else:
        walk = {"baseline": S.search_baseline, "pruned": S.search_pruned, "stepwise": S.search_stepwise}[method]
        found = walk(counter, shape, constraints, order=order, objective=objective, scale=scale, **options)
    if found.cell is None and repair and not exact:
        return rewrite_for_coverage(query, constraints, bins=bins, method=method, order=order, objective=objective, corner=corner, **options)
    if found.cell is None:
        reach = query.base.where(" AND ".join(f"({p.expr}) IS NOT NULL" for p in query.predicates))
        _, most = query.counts(constraints, reach)
        status = "grid_infeasible" if check(most, constraints) else "data_infeasible"
        return RewriteResult(query, constraints, ax, status, None, before, None, None, found.stats)
    result = RewriteResult(query, constraints, ax, "rewritten", found.cell, before, found.total, found.counts, found.stats)
    if verify and not exact:
        result = verify_rewrite(result)
        if repair and not result.verified:
            result = repair_rewrite(result)
    else:
        result.verified = True if verify else None
    return result


def verify_rewrite(result: RewriteResult) -> RewriteResult:
    """Exact counts of the query and of the chosen one replace the estimates; one scan."""
    origin = (0,) * len(result.axes)
    counter = BatchScanEstimator(result.query, result.constraints, result.axes, 2)
    counter.fetch([origin, result.cell])
    total, counts = counter(result.cell)
    return replace(result, before=counter(origin)[0], total=total, counts=counts, verified=check(counts, result.constraints))


def repair_rewrite(result: RewriteResult, batch: int = 32) -> RewriteResult:
    """From an answer that only the sample found sufficient to one that is: cells at and
    above it, at growing distance, counted exactly in batches of one scan each; of the first
    batch that has any, the smallest. That is sufficient and near, but not always the grid's
    smallest, which takes the histogram of the whole table (``estimator="grid"``)."""
    start, shape = result.cell, tuple(a.points - i for a, i in zip(result.axes, result.cell))
    counter = BatchScanEstimator(result.query, result.constraints, result.axes, batch)
    pending: list[tuple[int, ...]] = []

    def first(cells):
        counter.fetch(cells)
        good = [c for c in cells if check(counter(c)[1], result.constraints)]
        return min(good, key=lambda c: (counter(c)[0], c)) if good else None

    for step in S.cell_order("l2", shape):
        pending.append(tuple(a + b for a, b in zip(start, step)))
        if len(pending) == batch:
            hit = first(pending)
            if hit:
                break
            pending = []
    else:
        hit = first(pending) if pending else None
    if not hit:
        return result
    total, counts = counter(hit)
    return replace(result, status="rewritten", cell=hit, total=total, counts=counts, verified=True)


def apply_rewrite(query: CoverageQuery, constants: list[float]) -> DataFrame:
    return query.at(constants)


def explain_rewrite(result: RewriteResult) -> DataFrame:
    """Trace: per predicate the old and the new constant, per constraint the rows gained."""
    spark = result.query.base.sparkSession
    rows = []
    for p, new in zip((a.predicate for a in result.axes), result.constants or []):
        rows.append(("predicate", f"{p.expr} {p.op}", float(p.value), float(new)))
    _, old = result.query.counts(result.constraints)
    for c, a, b in zip(result.constraints, old, result.counts or ()):
        rows.append(("constraint", str(c.value), float(a), float(b)))
    return spark.createDataFrame(rows, "kind string, item string, before double, after double")
