"""Registered queries against their SQL on the smoke tables; the entry without optional parts."""

import importlib
import os
import sys

import duckdb
import pytest

import __spark_entry__ as entry
from coverage_rewriter.plans.domain import axes
from coverage_rewriter.plans.grid import grid_histogram
from coverage_rewriter.plans.measures import SparkCost, coverage_report, relaxation_degree, rewrite_distance, selectivity
from coverage_rewriter.plans.model import CoverageConstraint
from coverage_rewriter.sources.tables import TABLES, jdbc_options, load_histogram, load_tables, save_histogram
from coverage_rewriter.workloads import WORKLOADS

SMOKE = "/root/testdata/sf0.001"
needs_tables = pytest.mark.skipif(not os.path.isdir(SMOKE), reason="no smoke tables")
CHOSEN = [
    "rewrite_stepwise_w2", "rewrite_open_w2", "rewrite_distance_objective_w2", "rewrite_cc2_w2", "rewrite_pruned_j2", "histogram_x13",
    "frontier_w2", "lock_dimensional_w2", "live_cells_w2", "coverage_report_w2", "gained_rows_e2", "op_filter_or", "op_join_asof",
    "op_join_preaggregated", "op_set_gained", "op_solve_many", "stream_coverage_tumbling", "stream_coverage_sliding", "stream_histogram_merge",
    "stream_dedup", "stream_stateful_alarm", "scan_orc_roundtrip",
]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SMOKE}/{t}.parquet'")
    return con


def flat(rows):
    return sorted(str(tuple(round(float(v), 6) if isinstance(v, float) else v for v in r)) for r in rows)


@needs_tables
@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_its_sql(spark, duck, name):
    got = entry.queries()[name](spark, SMOKE)
    want = duck.sql(entry.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    picked = ", ".join(f'"{c}"' for c in columns)
    assert flat(got.select(*columns).collect()) == flat(duck.sql(f"SELECT {picked} FROM want").fetchall())


@needs_tables
def test_entry_and_names(spark):
    assert entry.entry(spark).count() == 1
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_without_the_optional_parts(monkeypatch):
    for name in ("coverage_rewriter.llm", "coverage_rewriter.llm.queries", "corpus_pipeline"):
        monkeypatch.setitem(sys.modules, name, None)
    try:
        bare = importlib.reload(entry)
        assert "rewrite_stepwise_w2" in bare.queries() and "pipeline" not in bare.queries()
        assert not any(n.startswith("op1_") for n in bare.queries())
    finally:
        monkeypatch.undo()
        importlib.reload(entry)


@needs_tables
def test_synopsis_tables_and_cost(spark, tmp_path):
    tables = load_tables(spark, SMOKE, ["lineitem", "orders"])
    assert spark.table("orders").count() == tables["orders"].count()
    query = WORKLOADS["w2"].query(spark, SMOKE)
    hist = grid_histogram(query, [CoverageConstraint("R", 0)], axes(query, 8))
    path = f"file://{tmp_path}/synopses"
    save_histogram(hist, path, "w2-8")
    assert {tuple(r) for r in load_histogram(spark, path, "w2-8").select(hist.columns).collect()} == {tuple(r) for r in hist.collect()}
    with SparkCost(spark) as cost:
        hist.collect()
    assert cost.jobs >= 1
    assert 0 < selectivity(query) < 1


def test_measures(spark, toy):
    from coverage_rewriter.plans.model import CoverageQuery, RelaxablePredicate

    assert relaxation_degree(0, 5) is None and relaxation_degree(2, 3) == 0.5
    assert rewrite_distance([0.0, 0.0], [3.0, 4.0]) == 5.0
    assert rewrite_distance([0.0, 0.0], [3.0, 4.0], "index", [3.0, 4.0]) == pytest.approx(2**0.5)
    assert jdbc_options("u", "t", "c", 0, 9, 3)["numPartitions"] == "3"
    query = CoverageQuery(toy, [RelaxablePredicate("x", "<", 10.0), RelaxablePredicate("y", "<", 10.0)], "s")
    row = coverage_report(query, [CoverageConstraint("f", 2)], query.at([12.0, 10.0])).first()
    assert (row.before, row.after, row.slack_before, row.slack_after) == (1, 2, -1, 0)
