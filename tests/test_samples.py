"""Samples of more rows than may come to the driver."""

from pyspark.sql import functions as F

from coverage_rewriter.plans import estimate
from coverage_rewriter.plans.domain import axes
from coverage_rewriter.plans.estimate import GridEstimator, SampleMatrixEstimator
from coverage_rewriter.plans.model import CoverageConstraint, CoverageQuery, RelaxablePredicate


def spread(spark, rows):
    i = F.col("id")
    base = spark.range(rows).select((i % 23).cast("double").alias("x"), (i % 19).cast("double").alias("y"), F.when(i % 3 == 0, "f").otherwise("m").alias("s"))
    query = CoverageQuery(base, [RelaxablePredicate("x", "<", 5.0), RelaxablePredicate("y", "<", 4.0)], "s")
    return query, [CoverageConstraint("f", 0), CoverageConstraint("m", 0)], axes(query, 8)


def test_a_sample_of_millions_of_rows_is_held_as_counted_vectors(spark):
    query, ks, ax = spread(spark, 4_000_000)
    exact, sampled = GridEstimator(query, ks, ax), SampleMatrixEstimator(query, ks, ax, query.base, 8_000_000)
    for cell in ((0, 0), (3, 5), (7, 7)):
        total, counts = exact(cell)
        assert sampled(cell) == (2 * total, tuple(2 * n for n in counts))


def test_a_sample_of_too_many_vectors_is_counted_where_it_lies(spark, monkeypatch):
    query, ks, ax = spread(spark, 2_000)
    exact = GridEstimator(query, ks, ax)
    monkeypatch.setattr(estimate, "MAX_SAMPLE_VECTORS", 5)
    sampled = SampleMatrixEstimator(query, ks, ax, query.base, 2_000)
    assert sampled.scan is not None
    for cell in ((0, 0), (3, 5), (7, 7)):
        assert sampled(cell) == exact(cell)
