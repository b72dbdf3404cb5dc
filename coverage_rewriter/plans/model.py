"""What is rewritten: relaxable predicates, coverage constraints, and the query as a point."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.columns import axis_value

UPPER_OPS, LOWER_OPS = ("<", "<="), (">", ">=")


@dataclass(frozen=True)
class RelaxablePredicate:
    """``expr op value`` on an ordered expression.

    The constant of an upper bound may rise, that of a lower bound may fall; the column
    itself is never negated. ``expr`` is Spark SQL text over the query's base. ``source``
    is the relation whose observed extreme limits the axis (default: the base)."""

    expr: str
    op: str
    value: float
    source: DataFrame | None = field(default=None, compare=False, repr=False)

    def __post_init__(self) -> None:
        if self.op not in UPPER_OPS + LOWER_OPS:
            raise ValueError(f"not a relaxable comparison: {self.op}")

    @property
    def direction(self) -> int:
        return 1 if self.op in UPPER_OPS else -1

    def axis(self, schema_of: DataFrame) -> Column:
        return axis_value(schema_of, self.expr)

    def test(self, value: Column, constant) -> Column:
        other = constant if isinstance(constant, Column) else F.lit(float(constant))
        return {"<": value < other, "<=": value <= other, ">": value > other, ">=": value >= other}[self.op]


def between(expr: str, low: float, high: float, source: DataFrame | None = None) -> list[RelaxablePredicate]:
    """``low < expr < high`` as two independent predicates."""
    return [RelaxablePredicate(expr, ">", low, source), RelaxablePredicate(expr, "<", high, source)]


def equals(expr: str, value: float, source: DataFrame | None = None) -> list[RelaxablePredicate]:
    """``expr = value`` as a lower and an upper bound at the same constant."""
    return [RelaxablePredicate(expr, ">=", value, source), RelaxablePredicate(expr, "<=", value, source)]


def ordinal(column: str, order: list[str]) -> str:
    """Expression that ranks the values of a categorical column by a given order."""
    quoted = ", ".join("'" + v.replace("'", "\\'") + "'" for v in order)
    return f"nullif(array_position(array({quoted}), {column}), 0)"


@dataclass(frozen=True)
class CoverageConstraint:
    """At least ``at_least`` rows of the result have ``value`` in the sensitive attribute."""

    value: object
    at_least: int


def check(counts: tuple[int, ...], constraints: list[CoverageConstraint]) -> bool:
    return all(n >= c.at_least for n, c in zip(counts, constraints))


@dataclass(frozen=True)
class CoverageQuery:
    """A select-project-join query: a base without the relaxable filter, the relaxable
    predicates in axis order, and the sensitive attribute of its output."""

    base: DataFrame
    predicates: tuple[RelaxablePredicate, ...]
    sensitive: str

    def __init__(self, base: DataFrame, predicates, sensitive: str):
        object.__setattr__(self, "base", base)
        object.__setattr__(self, "predicates", tuple(predicates))
        object.__setattr__(self, "sensitive", sensitive)
        if not self.predicates:
            raise ValueError("a query needs at least one relaxable predicate")

    @property
    def d(self) -> int:
        return len(self.predicates)

    def at(self, constants) -> DataFrame:
        """The query with other constants (on the double scale of the axes)."""
        tests = [p.test(p.axis(self.base), c) for p, c in zip(self.predicates, constants)]
        return self.base.where(reduce(lambda a, b: a & b, tests))

    def original(self) -> DataFrame:
        return self.at([p.value for p in self.predicates])

    def counts(self, constraints: list[CoverageConstraint], df: DataFrame | None = None) -> tuple[int, tuple[int, ...]]:
        """Result size and the constrained values' counts, in one pass."""
        aggs = [F.count(F.lit(1)).alias("total")] + [
            F.count_if(F.col(self.sensitive) == F.lit(c.value)).alias(f"n{i}") for i, c in enumerate(constraints)
        ]
        row = (self.original() if df is None else df).agg(*aggs).first()
        return row[0], tuple(row[1:])


def constraint_from_increase(query: CoverageQuery, value, percent: int) -> CoverageConstraint:
    """Current count plus ``percent`` %, rounded up, in integers."""
    now = query.counts([CoverageConstraint(value, 0)])[1][0]
    return CoverageConstraint(value, raised(now, percent))


def raised(count: int, percent: int) -> int:
    return -(-count * (100 + percent) // 100)


class ConstraintRegistry:
    """Rules that hold for every query on a table's attribute, known to the system."""

    def __init__(self) -> None:
        self._rules: dict[tuple[str, str], list[CoverageConstraint]] = {}

    def register(self, table: str, attribute: str, constraint: CoverageConstraint) -> None:
        rules = self._rules.setdefault((table, attribute), [])
        rules[:] = [r for r in rules if r.value != constraint.value] + [constraint]

    def lookup(self, table: str, attribute: str) -> list[CoverageConstraint]:
        return list(self._rules.get((table, attribute), []))

    def added_to(self, constraints: list[CoverageConstraint], tables: tuple[str, ...], attribute: str) -> list[CoverageConstraint]:
        """The given constraints and the tables' rules on the attribute, the stricter of two
        on one value."""
        least: dict = {}
        for c in [*constraints, *(r for t in tables for r in self.lookup(t, attribute))]:
            least[c.value] = max(c.at_least, least.get(c.value, c.at_least))
        return [CoverageConstraint(v, n) for v, n in least.items()]


def typed_constant(kind: T.DataType, op: str, value: float) -> tuple[str, str]:
    """(comparison, SQL literal) in the column's own type that accepts the same rows as the
    double threshold does: on discrete types the constant is rounded inward."""
    import math

    up = op in ("<", ">=")
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return op, f"{value!r}D" if math.isfinite(value) else f"double('{value}')"
    if isinstance(kind, T.DecimalType):
        from decimal import ROUND_CEILING, ROUND_FLOOR, Decimal

        # exact thresholds of the axis are doubles; compare on the unscaled grid
        cut = Decimal(value).quantize(Decimal(1).scaleb(-kind.scale), rounding=ROUND_CEILING if up else ROUND_FLOOR)
        return op, f"CAST('{cut}' AS DECIMAL({max(kind.precision, 20)},{kind.scale}))"
    whole = math.ceil(value) if up else math.floor(value)
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return op, f"{whole}L"
    if isinstance(kind, T.TimestampType):
        return op, f"timestamp_micros({whole}L)"  # an instant, whatever zone the session shows it in
    if isinstance(kind, T.DayTimeIntervalType):
        sign, (seconds, micros) = "-" if whole < 0 else "", divmod(abs(whole), 1_000_000)
        return op, f"make_dt_interval(0, 0, 0, CAST('{sign}{seconds}.{micros:06d}' AS DECIMAL(18,6)))"
    if isinstance(kind, T.YearMonthIntervalType):
        return op, f"make_ym_interval(0, {whole})"
    if isinstance(kind, T.TimestampNTZType):
        import datetime as dt

        at = dt.datetime(1970, 1, 1) + dt.timedelta(microseconds=whole)
        return op, f"TIMESTAMP_NTZ'{at.isoformat(sep=' ')}'"
    if isinstance(kind, T.DateType):
        import datetime as dt

        days = math.ceil(value / 86_400e6) if up else math.floor(value / 86_400e6)
        return op, f"DATE'{(dt.date(1970, 1, 1) + dt.timedelta(days=days)).isoformat()}'"
    return op, f"{value!r}D"


def with_value(p: RelaxablePredicate, value: float) -> RelaxablePredicate:
    return replace(p, value=value)
