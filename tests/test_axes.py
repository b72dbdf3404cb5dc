"""Entry indexes, typed constants, front end, samples and rules."""

import datetime as dt
import math
from decimal import Decimal

import pytest
from pyspark.sql import functions as F

from coverage_rewriter.functions.columns import entry_index, entry_index_by_count
from coverage_rewriter.plans import sampling
from coverage_rewriter.plans.domain import axes, equi_depth_thresholds
from coverage_rewriter.plans.frontend import check_monotone, from_dataframe, from_sql
from coverage_rewriter.plans.model import ConstraintRegistry, CoverageConstraint, CoverageQuery, RelaxablePredicate, between, equals, raised
from coverage_rewriter.plans.rewrite import rewrite_for_coverage


@pytest.mark.parametrize("op", ["<", "<=", ">", ">="])
@pytest.mark.parametrize("start, step, points", [(10.0, 0.1, 8), (0.02, 0.02, 5), (3.0, 0.0, 4), (-7.0, 1e-3, 16)])
def test_entry_index_on_and_off_thresholds(spark, op, start, step, points):
    sign = 1 if op[0] == "<" else -1
    cuts = [start + sign * step * float(i) for i in range(points)]
    values = cuts + [math.nextafter(c, s) for c in cuts for s in (-math.inf, math.inf)]
    values += [None, float("nan"), math.inf, -math.inf, 0.0, -(2.0**63), 2.0**63]
    df = spark.createDataFrame([(v,) for v in values], "x double")
    got = df.select("x", entry_index(F.col("x"), op, start, step, points).alias("a"), entry_index_by_count(F.col("x"), op, cuts).alias("b"))
    for r in got.collect():
        assert r.a == r.b, r


def test_open_end_takes_every_value(spark):
    df = spark.createDataFrame([(1.0,), (99.0,), (None,)], "x double")
    assert [r[0] for r in df.select(entry_index(F.col("x"), "<", 10.0, 1.0, 5, True)).collect()] == [0, 4, None]


def typed(spark):
    rows = [
        (i, Decimal(i) / 4, dt.date(2020, 1, 1) + dt.timedelta(days=i), dt.datetime(2020, 1, 1) + dt.timedelta(hours=7 * i), "ab"[i % 2]) for i in range(60)
    ]
    return spark.createDataFrame(rows, "i int, m decimal(12,2), d date, t timestamp_ntz, s string")


@pytest.mark.parametrize(
    "expr, op, value",
    [
        ("i", "<", 7.0), ("i", ">", 40.0), ("i", "<=", 6.0), ("i", ">=", 44.0), ("m", "<", 3.0), ("m", ">=", 11.0),
        ("d", "<", dt.datetime(2020, 1, 9).timestamp() * 1e6), ("t", ">", dt.datetime(2020, 1, 12).timestamp() * 1e6),
    ],
)
def test_typed_constants_keep_the_row_set(spark, expr, op, value):
    base = typed(spark)
    query = CoverageQuery(base, [RelaxablePredicate(expr, op, value)], "s")
    now = query.counts([CoverageConstraint("a", 0)])[1][0]
    result = rewrite_for_coverage(query, [CoverageConstraint("a", now + 5)], bins=16)
    assert result.status == "rewritten"
    same = query.at(result.constants)
    assert result.dataframe().exceptAll(same).count() == 0 == same.exceptAll(result.dataframe()).count()
    assert result.total == same.count() and result.counts[0] >= now + 5


def test_equality_ranges_and_covered(spark):
    base = typed(spark)
    for predicates in (equals("i", 30.0), between("i", 28.0, 32.0)):
        query = CoverageQuery(base, predicates, "s")
        result = rewrite_for_coverage(query, [CoverageConstraint("b", 4)], bins=8)
        assert result.status == "rewritten" and result.counts[0] >= 4
        assert query.original().exceptAll(result.dataframe()).count() == 0
    query = CoverageQuery(base, between("i", 0.0, 50.0), "s")
    assert rewrite_for_coverage(query, [CoverageConstraint("a", 1)]).status == "covered"
    assert rewrite_for_coverage(query, [CoverageConstraint("absent", 1)]).status == "data_infeasible"


def test_increase_is_the_constraint_it_stands_for(spark):
    query = CoverageQuery(typed(spark), [RelaxablePredicate("i", "<", 21.0)], "s")
    a = rewrite_for_coverage(query, increase={"a": 50}, bins=16)
    b = rewrite_for_coverage(query, [CoverageConstraint("a", raised(query.counts([CoverageConstraint("a", 0)])[1][0], 50))], bins=16)
    assert (a.cell, a.constraints) == (b.cell, b.constraints)
    with pytest.raises(ValueError):
        rewrite_for_coverage(query)


def test_empty_query_has_no_relaxation_degree(spark):
    query = CoverageQuery(typed(spark), [RelaxablePredicate("i", "<", 0.0)], "s")
    assert rewrite_for_coverage(query, [CoverageConstraint("a", 3)], bins=8).relaxation is None


def test_constant_past_the_extreme_is_one_live_index(spark):
    query = CoverageQuery(typed(spark), [RelaxablePredicate("i", "<", 1000.0), RelaxablePredicate("m", "<", 2.0)], "s")
    assert axes(query, 4)[0].step == 0.0
    result = rewrite_for_coverage(query, [CoverageConstraint("a", 10)], bins=8)
    assert result.cell[0] == 0


def test_from_sql_and_dataframe(spark):
    typed(spark).createOrReplaceTempView("typed_rows")
    text = "SELECT i, m, s FROM typed_rows WHERE i < :v AND s IN ('a', 'b') AND m >= :w"
    query = from_sql(spark, text, {"v": 9, "w": 0.5}, "s", [("i", "<", "v"), ("m", ">=", "w")])
    assert query.original().count() == spark.sql(text, args={"v": 9, "w": 0.5}).count()
    df = typed(spark).where("i < 9 AND s = 'a' AND i >= 2")
    pulled = from_dataframe(df, "s")
    assert {(p.expr, p.op, p.value) for p in pulled.predicates} == {("i", "<", 9.0), ("i", ">=", 2.0)}
    assert pulled.original().count() == df.count()
    with pytest.raises(ValueError):
        from_sql(spark, text, {"v": 9, "w": 0.5}, "s", [("i", "<", "nothing")])


@pytest.mark.parametrize(
    "text",
    [
        "SELECT * FROM typed_rows WHERE i < :v OR s = 'a'", "SELECT * FROM typed_rows WHERE NOT (i < :v)", "SELECT * FROM typed_rows WHERE (i < :v) = false",
        "SELECT s, count(*) AS n FROM typed_rows WHERE i < :v GROUP BY s", "SELECT * FROM typed_rows WHERE i IN (SELECT i FROM typed_rows WHERE i < :v)",
        "SELECT *, i < :v AS low FROM typed_rows", "SELECT a.* FROM typed_rows a LEFT JOIN (SELECT * FROM typed_rows WHERE i < :v) b ON a.i = b.i",
    ],
)
def test_from_sql_refuses_what_it_would_change(spark, text):
    typed(spark).createOrReplaceTempView("typed_rows")
    with pytest.raises(ValueError):
        from_sql(spark, text, {"v": 9}, "s", [("i", "<", "v")])


def test_from_dataframe_keeps_texts_that_look_like_conditions(spark):
    df = typed(spark).where("i < 9 AND s != 'a) AND (b' AND NOT (i < 2)")
    query = from_dataframe(df, "s")
    assert [(p.expr, p.op, p.value) for p in query.predicates] == [("i", "<", 9.0)]
    assert query.original().count() == df.count() == 7


@pytest.mark.parametrize("zone", ["UTC", "America/Los_Angeles", "Asia/Tokyo"])
@pytest.mark.parametrize("op, value", [("<", 20 * 3600e6), (">=", 60 * 3600e6)])
@pytest.mark.parametrize("expr", ["timestamp_seconds(i * 3600 + 59)", "make_dt_interval(0, i, 0, 0.5)", "make_dt_interval(0, -i)", "make_ym_interval(0, i)"])
def test_instants_and_intervals(spark, zone, op, value, expr):
    base = typed(spark)
    value = value / 3600e6 if "ym" in expr else -value if "-i" in expr else value
    was = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", zone)
    try:
        query = CoverageQuery(base, [RelaxablePredicate(expr, op, value)], "s")
        now = query.counts([CoverageConstraint("a", 0)])[1][0]
        result = rewrite_for_coverage(query, [CoverageConstraint("a", now + 4)], bins=16)
        if result.status == "rewritten":
            assert result.total == result.dataframe().count() == query.at(result.constants).count() and result.counts[0] >= now + 4
        else:
            assert "-i" in expr
    finally:
        spark.conf.set("spark.sql.session.timeZone", was)


def test_monotone_check(spark):
    base = typed(spark)
    inside = base.where("i < 9")
    assert check_monotone(inside.join(base.select("i"), "i"), ["i"]).ok
    assert not check_monotone(inside.limit(3), ["i"]).ok
    assert not check_monotone(inside.groupBy("s").count(), ["i"]).ok
    assert not check_monotone(base.join(inside, "i", "left_anti"), ["i"]).ok
    assert check_monotone(inside.union(base), ["i"]).estimator == "scan"
    assert not check_monotone(base.where("NOT (s = 'a' AND i < 9)"), ["i"]).ok
    assert not check_monotone(base.where("IF(i < 9, false, true)"), ["i"]).ok
    assert check_monotone(base.where("i < 9 OR s = 'a'"), ["i"]).ok


def test_samples(spark):
    base = typed(spark)
    a = {r.i for r in sampling.uniform_sample(base, 20, 3).collect()}
    b = {r.i for r in sampling.uniform_sample(base.repartition(7), 20, 3, rows=60 * 5).collect()}
    assert len(a) == 20 and a == b
    assert sampling.uniform_sample(base, 500).count() == 60
    assert sampling.sample_size(0.01, 0.95) == 9604
    assert sampling.sample_size(0.01, 0.99) == 16_588 and sampling.sample_size(0.001, 0.99, 48_842) == 47_445
    lo, hi = sampling.count_interval(25, 100, 10_000)
    assert lo < 2500 < hi
    catalog = sampling.SampleCatalog()
    for _ in range(2):
        catalog.get(("shape",), lambda: sampling.uniform_sample(base, 5))
    assert catalog.hits == 1
    catalog.clear()


def test_sample_answers_are_verified_and_repaired(spark):
    base = spark.range(4000).selectExpr("double(id % 997) AS x", "CASE WHEN id % 3 = 0 THEN 'f' ELSE 'm' END AS s")
    query = CoverageQuery(base, [RelaxablePredicate("x", "<", 100.0)], "s")
    k = CoverageConstraint("f", 200)
    result = rewrite_for_coverage(query, [k], sample=sampling.uniform_sample(base, 300), repair=True)
    assert result.verified and query.counts([k], result.dataframe())[1][0] >= 200


def test_a_sample_that_says_covered_is_not_believed(spark):
    base = spark.range(4000).selectExpr("double(id % 997) AS x", "CASE WHEN id % 3 = 0 THEN 'f' ELSE 'm' END AS s")
    query = CoverageQuery(base, [RelaxablePredicate("x", "<", 100.0)], "s")
    k = CoverageConstraint("f", 200)
    biased = base.where("s = 'f'")
    options = {"sample": biased, "population": 8000}
    doubted = rewrite_for_coverage(query, [k], **options)
    exact = query.counts([k])
    assert (doubted.status, doubted.verified, doubted.before, doubted.counts) == ("sample_covered", False, *exact)
    mended = rewrite_for_coverage(query, [k], repair=True, **options)
    assert mended.status == "rewritten" and mended.verified and query.counts([k], mended.dataframe())[1][0] >= 200
    assert mended.relaxation == (mended.dataframe().count() - exact[0]) / exact[0]
    blind = rewrite_for_coverage(query, [k], sample=base.where("s = 'm'"), population=4000, repair=True)
    assert blind.status == "rewritten" and blind.counts[0] >= 200


def test_rules_are_asked_as_well(spark):
    base = typed(spark)
    query = CoverageQuery(base, [RelaxablePredicate("i", "<", 9.0)], "s")
    book = ConstraintRegistry()
    book.register("typed_rows", "s", CoverageConstraint("a", 12))
    a = rewrite_for_coverage(query, rules=book, tables=("typed_rows",), bins=16)
    b = rewrite_for_coverage(query, [CoverageConstraint("a", 12)], bins=16)
    assert a.cell == b.cell and a.counts[0] >= 12
    assert rewrite_for_coverage(query, [CoverageConstraint("a", 1)], rules=book, tables=("others",)).status == "covered"


def test_rules_and_percentages():
    book = ConstraintRegistry()
    book.register("people", "sex", CoverageConstraint("f", 10))
    book.register("people", "sex", CoverageConstraint("f", 12))
    assert book.lookup("people", "sex") == [CoverageConstraint("f", 12)] and book.lookup("people", "age") == []
    assert (raised(365, 25), raised(4, 25), raised(0, 66)) == (457, 5, 0)


def test_equi_depth(spark):
    query = CoverageQuery(typed(spark), [RelaxablePredicate("i", "<", 20.0)], "s")
    assert equi_depth_thresholds(query, 0, 4)[0] == 20.0


def test_histogram_plan_reads_little(spark):
    from coverage_rewriter.plans.grid import grid_histogram
    from coverage_rewriter.workloads import WORKLOADS

    query = WORKLOADS["w2"].query(spark, "/root/testdata/sf0.001")
    plan = grid_histogram(query, [CoverageConstraint("R", 0)], axes(query, 32))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Scan parquet") >= 1 and plan.count("Exchange hashpartitioning") == 1
    assert "ReadSchema: struct<l_quantity:double,l_extendedprice:double,l_returnflag:string>" in plan
    assert "GreaterThan(l_quantity" in plan and "GreaterThan(l_extendedprice" in plan


def test_histogram_code_is_short_enough_for_the_jit(spark):
    from coverage_rewriter.plans.grid import grid_histogram
    from coverage_rewriter.workloads import WORKLOADS

    query = WORKLOADS["w4"].query(spark, "/root/testdata/sf0.001")
    adaptive = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = grid_histogram(query, [CoverageConstraint("R", 0)], axes(query, 32))._jdf.queryExecution().executedPlan()
        parts = getattr(getattr(spark._jvm.org.apache.spark.sql.execution.debug, "package$"), "MODULE$").codegenStringSeq(plan)
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", adaptive)
    # the compiler leaves methods of more than 8000 bytes to the interpreter
    assert 0 < max(parts.apply(i)._3().maxMethodCodeSize() for i in range(parts.size())) < 8000
