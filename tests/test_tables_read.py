"""Queries on functions of cells and texts get their rows from a given table."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from coverage_rewriter.plans.sampling import sample_size

SMOKE = "/root/testdata/sf0.001"
needs_tables = pytest.mark.skipif(not os.path.isdir(SMOKE), reason="no smoke tables")
NAMES = [
    "from_sql_refused", "op_scalar_distance", "op_scalar_dominance", "op_scalar_pack_cell", "op_sort_visit_order", "op_udf_cell_dominance",
    "op_udtf_grid_cells",
]


def from_duck(name):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{SMOKE}/lineitem.parquet'")
    return con.sql(entry.oracle_sql()[name])


@needs_tables
@pytest.mark.parametrize("name", NAMES)
def test_rows_come_from_the_table(spark, name):
    got, want = entry.queries()[name](spark, SMOKE), from_duck(name)
    assert [f.rsplit("/", 1)[-1] for f in got.inputFiles()] == ["lineitem.parquet"]
    at = [want.columns.index(c) for c in got.columns]
    assert sorted(tuple(r) for r in got.collect()) == sorted(tuple(r[i] for i in at) for r in want.fetchall())


@needs_tables
def test_sample_sizes_are_corrected_for_the_table(spark):
    most = spark.read.parquet(f"{SMOKE}/lineitem.parquet").where("l_quantity IS NOT NULL AND l_extendedprice IS NOT NULL").count()
    rows = entry.queries()["sample_sizes"](spark, SMOKE).collect()
    assert [r.corrected for r in rows] == [sample_size(r.error, r.confidence, most) for r in rows]
    assert sorted(map(tuple, rows)) == sorted(from_duck("sample_sizes").fetchall())
