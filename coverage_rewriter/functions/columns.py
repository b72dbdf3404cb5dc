"""Column functions of the engine; all stay inside JVM expressions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def micros(column: Column, kind: T.DataType) -> Column:
    """Microseconds since 1970 of a date or timestamp, free of the session time zone for
    dates and timestamps without one."""
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column)
    days = F.datediff(column, F.lit("1970-01-01").cast("date")).cast("long") * 86_400_000_000
    if isinstance(kind, T.DateType):
        return days
    seconds = F.hour(column) * 3600 + F.minute(column) * 60
    return days + seconds.cast("long") * 1_000_000 + (F.extract(F.lit("SECOND"), column) * 1_000_000).cast("long")


def axis_value(df: DataFrame, expr: str) -> Column:
    """An ordered expression on the double scale of its axis."""
    column = F.expr(expr)
    kind = df.select(column).schema[0].dataType
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return micros(column, kind).cast("double")
    if isinstance(kind, T.DayTimeIntervalType):
        whole = f"CAST(({expr}) AS INTERVAL DAY TO SECOND)"
        part = lambda unit: F.expr(f"extract({unit} FROM {whole})")
        seconds = (part("DAY") * 24 + part("HOUR")) * 3600 + part("MINUTE") * 60
        return (seconds.cast("long") * 1_000_000 + (part("SECOND") * 1_000_000).cast("long")).cast("double")
    if isinstance(kind, T.YearMonthIntervalType):
        whole = f"CAST(({expr}) AS INTERVAL YEAR TO MONTH)"
        return F.expr(f"extract(YEAR FROM {whole}) * 12 + extract(MONTH FROM {whole})").cast("double")
    return column.cast("double")


def entry_guess(value: Column, op: str, start: float, step: float, points: int) -> Column:
    """Where the closed form puts a value: no later than its entry index and at most two
    places before it; ``points`` if no threshold takes it. Null for null."""
    if step <= 0:
        guess = F.lit(0)
    else:
        sign = 1.0 if op in ("<", "<=") else -1.0
        steps = F.ceil((value - F.lit(start)) * F.lit(sign) / F.lit(step))
        # clamped before the subtraction, which infinite values would overflow
        guess = F.least(F.greatest(steps, F.lit(1)), F.lit(points + 1)) - 1
    if op in ("<", "<="):  # NaN is above every number: an upper bound never takes it, a lower one at once
        guess = F.when(F.isnan(value), F.lit(points)).otherwise(guess)
    return F.when(value.isNotNull(), guess).cast("int")


def entry_settled(value: Column, guess: Column, op: str, start: float, step: float, points: int) -> Column:
    """The entry index from the guess: one place on for each of the next two thresholds that
    rejects the value, computed with the operations and order that the search and the
    oracle use, so values that stand on a threshold fall on the right side. ``points`` or
    more if none takes it."""
    signed = step if op in ("<", "<=") else -step

    def rejects(i: Column) -> Column:
        at = F.lit(start) + F.lit(signed) * i.cast("double")
        return {"<": value >= at, "<=": value > at, ">": value <= at, ">=": value < at}[op].cast("int")

    if step <= 0:
        return F.when(rejects(F.lit(0)) == 1, F.lit(points)).otherwise(guess)
    return guess + rejects(guess) + rejects(guess + 1)


def entry_index(value: Column, op: str, start: float, step: float, points: int, open_end: bool = False) -> Column:
    """Least i in 0..points-1 for which ``value op start ± step * i`` holds; null if none.
    With ``open_end`` the last index takes every value.

    One expression; where it is counted over a table, ``entry_rows`` stages its parts as
    columns, which keeps the generated code short enough for the JIT compiler."""
    found = entry_settled(value, entry_guess(value, op, start, step, points), op, start, step, points)
    if open_end:
        return F.when(value.isNotNull(), F.least(found, F.lit(points - 1)))
    return F.when(found < points, found)


def entry_index_by_count(value: Column, op: str, thresholds: list[float]) -> Column:
    """Reference form: the number of thresholds that reject the value; null if all do."""
    given = F.array(*[F.lit(t) for t in thresholds])
    test = {"<": lambda t: value < t, "<=": lambda t: value <= t, ">": lambda t: value > t, ">=": lambda t: value >= t}[op]
    rejected = F.size(F.filter(given, lambda t: ~test(t)))
    return F.when(value.isNotNull() & (rejected < len(thresholds)), rejected)


def pack_cell(indexes: list[Column], bits: int) -> Column:
    """One long per cell; ``bits`` per axis."""
    if bits * len(indexes) > 63:
        raise ValueError("the packed cell needs more than 63 bits; use a sample matrix")
    return reduce(lambda a, b: a.bitwiseOR(b), [F.shiftleft(c.cast("long"), bits * j) for j, c in enumerate(indexes)])


def unpack_cell(packed: Column, d: int, bits: int) -> list[Column]:
    return [F.shiftright(packed, bits * j).bitwiseAND(F.lit((1 << bits) - 1)).cast("int") for j in range(d)]


def index_distance(indexes: list[Column]) -> Column:
    """Sum of squares of a cell's indexes."""
    return reduce(lambda a, b: a + b, [c.cast("long") * c.cast("long") for c in indexes])


def dominates(a: Column, b: Column) -> Column:
    """Whether array ``a`` is at least array ``b`` in every place."""
    return F.forall(F.zip_with(a, b, lambda x, y: x >= y), lambda ok: ok)


def relaxation(total: Column, before: Column) -> Column:
    """Relaxation degree; null when the query was empty."""
    return F.round(F.try_divide((total - before).cast("double"), before.cast("double")), 6)
