"""Axes of the candidate grid: observed extremes, bins and thresholds."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F

from .model import CoverageQuery, RelaxablePredicate

CORNERS = ("literal", "inclusive", "open")


def bins_for(m: int) -> int:
    return 1 << m


def levels_of(bins: int) -> int:
    m = bins.bit_length() - 1
    if bins < 1 or 1 << m != bins:
        raise ValueError("bins must be a power of two")
    return m


@dataclass(frozen=True)
class Axis:
    """One axis: the predicate, its step, the number of points, and whether the last one
    takes every non-null value."""

    predicate: RelaxablePredicate
    step: float
    bins: int
    corner: str = "literal"

    @property
    def points(self) -> int:
        return self.bins + (self.corner != "literal")

    @property
    def open_end(self) -> bool:
        return self.corner == "open"

    def threshold(self, i: int) -> float:
        return self.predicate.value + self.predicate.direction * self.step * float(i)

    def thresholds(self) -> list[float]:
        return [self.threshold(i) for i in range(self.points)]


def attribute_bounds(query: CoverageQuery) -> list[float | None]:
    """The extreme in each predicate's direction of relaxation, one aggregate per source
    relation; infinities and NaN are no observed values of the axis."""
    out: list[float | None] = [None] * query.d
    groups: dict[int, list[int]] = {}
    for j, p in enumerate(query.predicates):
        groups.setdefault(id(p.source) if p.source is not None else 0, []).append(j)
    for members in groups.values():
        source = query.predicates[members[0]].source
        source = query.base if source is None else source
        aggs = []
        for j in members:
            p = query.predicates[j]
            value = p.axis(source)
            finite = F.when(~F.isnan(value) & (F.abs(value) < float("inf")), value)
            aggs.append((F.max(finite) if p.direction > 0 else F.min(finite)).alias(f"e{j}"))
        row = source.agg(*aggs).first()
        for j in members:
            out[j] = row[f"e{j}"]
    return out


def axes(query: CoverageQuery, bins: int, corner: str = "literal", bounds: list[float | None] | None = None) -> list[Axis]:
    """Axes of ``bins`` equal steps from each constant to the observed extreme. A constant
    already past the extreme has step 0 and one live index."""
    levels_of(bins)
    if corner not in CORNERS:
        raise ValueError(f"corner must be one of {CORNERS}")
    bounds = attribute_bounds(query) if bounds is None else bounds
    made = []
    for p, extreme in zip(query.predicates, bounds):
        room = 0.0 if extreme is None else max((extreme - p.value) * p.direction, 0.0)
        made.append(Axis(p, room / bins, bins, corner))
    return made


def equi_depth_thresholds(query: CoverageQuery, axis: int, bins: int, accuracy: int = 10_000) -> list[float]:
    """Thresholds at quantiles of the values past the constant instead of equal steps."""
    p = query.predicates[axis]
    source = query.base if p.source is None else p.source
    value = p.axis(source)
    outside = source.where(~p.test(value, p.value)).select(value.alias("v"))
    shares = [i / bins for i in range(1, bins)]
    got = outside.agg(F.percentile_approx("v", F.array(*map(F.lit, shares)), accuracy)).first()[0] or []
    return [p.value, *(got if p.direction > 0 else got[::-1])]
