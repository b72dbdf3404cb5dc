"""Scans, projections and filters, relaxable and fixed."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans.domain import axes
from ..plans.estimate import cell_query
from ..plans.grid import cumulative_grid_df, grid_histogram
from ..plans.model import CoverageConstraint, CoverageQuery, RelaxablePredicate, between, equals
from ..sources.tables import table
from .registry import Registry

QUERIES = Registry()

for _name, _op in (("lt", "<"), ("le", "<="), ("gt", ">"), ("ge", ">=")):

    def _compare(spark, sf, op=_op):
        li = table(spark, sf, "lineitem")
        query = CoverageQuery(li, [RelaxablePredicate("l_quantity", op, 25.0)], "l_returnflag")
        return query.original().groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))

    QUERIES[f"op_filter_{_name}"] = (
        _compare,
        f"SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity {_op} 25 GROUP BY 1",
    )


@QUERIES.query("op_filter_between", "SELECT count(*) AS n FROM lineitem WHERE l_quantity > 10 AND l_quantity < 20")
def op_filter_between(spark, sf):
    query = CoverageQuery(table(spark, sf, "lineitem"), between("l_quantity", 10.0, 20.0), "l_returnflag")
    return query.original().agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_filter_eq", "SELECT p_brand, count(*) AS n FROM part WHERE p_size = 15 GROUP BY 1")
def op_filter_eq(spark, sf):
    query = CoverageQuery(table(spark, sf, "part"), equals("p_size", 15.0), "p_brand")
    return query.original().groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_filter_fixed", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_linestatus = 'O' AND l_quantity > 42 GROUP BY 1"
)
def op_filter_fixed(spark, sf):
    base = table(spark, sf, "lineitem").where("l_linestatus = 'O'")
    query = CoverageQuery(base, [RelaxablePredicate("l_quantity", ">", 42.0)], "l_returnflag")
    return query.original().groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_filter_in", "SELECT p_brand, count(*) AS n FROM part WHERE p_brand IN ('Brand#11', 'Brand#23') GROUP BY 1")
def op_filter_in(spark, sf):
    return table(spark, sf, "part").where(F.col("p_brand").isin("Brand#11", "Brand#23")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_filter_like", "SELECT count(*) AS n FROM documents WHERE text LIKE '%token = %'")
def op_filter_like(spark, sf):
    return table(spark, sf, "documents").where(F.col("text").like("%token = %")).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_filter_rlike", "SELECT count(*) AS n FROM documents WHERE regexp_matches(text, '[0-9a-f]{40}')")
def op_filter_rlike(spark, sf):
    return table(spark, sf, "documents").where(F.col("text").rlike("[0-9a-f]{40}")).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_filter_null_logic",
    "SELECT count(*) AS rows, count(*) FILTER (toxic >= 0) AS passes, count(*) FILTER (NOT (toxic >= 0)) AS fails "
    "FROM documents LEFT JOIN labels USING (doc_id)",
)
def op_filter_null_logic(spark, sf):
    joined = table(spark, sf, "documents").join(table(spark, sf, "labels"), "doc_id", "left")
    ok = F.col("toxic") >= 0
    return joined.agg(F.count(F.lit(1)).alias("rows"), F.count_if(ok).alias("passes"), F.count_if(~ok).alias("fails"))


@QUERIES.query(
    "op_project_case_sensitive",
    "SELECT CASE WHEN l_returnflag = 'R' THEN 'minority' ELSE 'other' END AS grp, count(*) AS n FROM lineitem WHERE l_quantity > 42 GROUP BY 1",
)
def op_project_case_sensitive(spark, sf):
    base = table(spark, sf, "lineitem").withColumn("grp", F.when(F.col("l_returnflag") == "R", "minority").otherwise("other"))
    query = CoverageQuery(base, [RelaxablePredicate("l_quantity", ">", 42.0)], "grp")
    return query.original().groupBy("grp").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_filter_or",
    "WITH b AS (SELECT min(l_quantity) AS q, min(l_extendedprice) AS p FROM lineitem), "
    "s AS (SELECT greatest(42 - q, 0)::DOUBLE / 8::DOUBLE AS s1, greatest(85000 - p, 0)::DOUBLE / 8::DOUBLE AS s2 FROM b) "
    "SELECT i::INTEGER AS i, count(*) FILTER (l_quantity > (42::DOUBLE - s1 * i::DOUBLE) OR l_extendedprice > (85000::DOUBLE - s2 * i::DOUBLE)) AS n "
    "FROM lineitem, s, (SELECT unnest(range(8)) AS i) GROUP BY 1",
)
def op_filter_or(spark, sf):
    """Either predicate: |A or B| = |A| + |B| - |A and B| on the grid of both, along the diagonal."""
    li = table(spark, sf, "lineitem").select("l_quantity", "l_extendedprice", "l_returnflag")
    parts = [RelaxablePredicate("l_quantity", ">", 42.0, li), RelaxablePredicate("l_extendedprice", ">", 85000.0, li)]

    def along(predicates):
        query = CoverageQuery(li, predicates, "l_returnflag")
        ax = axes(query, 8)
        cells = cumulative_grid_df(grid_histogram(query, [CoverageConstraint("R", 0)], ax), [a.points for a in ax], 1)
        if len(predicates) == 2:
            cells = cells.where("b1 = b2")
        return cells.select(F.col("b1").alias("i"), "total")

    a, b, both = along(parts[:1]), along(parts[1:]), along(parts)
    out = a.withColumnRenamed("total", "x").join(b.withColumnRenamed("total", "y"), "i").join(both.withColumnRenamed("total", "z"), "i")
    return out.select("i", (F.col("x") + F.col("y") - F.col("z")).alias("n"))


@QUERIES.query(
    "scan_pruned_lineitem",
    "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 42 AND l_extendedprice > 85000 GROUP BY 1",
)
def scan_pruned_lineitem(spark, sf):
    """Reads three columns; both comparisons reach the Parquet reader."""
    li = table(spark, sf, "lineitem").where("l_quantity > 42D AND l_extendedprice > 85000D")
    return li.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_cell_to_query",
    "WITH b AS (SELECT min(l_quantity) AS q FROM lineitem) "
    "SELECT l_returnflag, count(*) AS n FROM lineitem, b WHERE l_quantity > (42::DOUBLE - (greatest(42 - q, 0)::DOUBLE / 8::DOUBLE) * 3::DOUBLE) GROUP BY 1",
)
def op_cell_to_query(spark, sf):
    query = CoverageQuery(table(spark, sf, "lineitem"), [RelaxablePredicate("l_quantity", ">", 42.0)], "l_returnflag")
    return cell_query(query, axes(query, 8), (3,)).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


_TRIP = "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem WHERE l_orderkey % 10 = 0 GROUP BY 1"


def _trip(kind: str):
    def run(spark, sf):
        from ..sources.roundtrip import through

        li = table(spark, sf, "lineitem").where("l_orderkey % 10 = 0").select("l_returnflag", "l_quantity")
        back = through(li, kind)
        return back.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))

    return run


for _kind in ("csv", "json", "orc"):
    QUERIES[f"scan_{_kind}_roundtrip"] = (_trip(_kind), _TRIP)
