"""Sorts and top-k."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.columns import index_distance
from ..plans.sampling import uniform_sample
from ..sources.tables import table
from ..workloads import WORKLOADS, entries_sql, grid_sql
from .registry import Registry
from .scalars import cells_entered
from .windows import _cells

QUERIES = Registry()
_W2 = WORKLOADS["w2"]
_OK = f"WITH {grid_sql(_W2, 8)}, k AS (SELECT (n1 * 125 + 99) // 100 AS k FROM grid WHERE b1 = 0 AND b2 = 0) SELECT grid.* FROM grid, k WHERE n1 >= k ORDER BY total, b1 * b1 + b2 * b2, b1, b2 LIMIT "


def _best(spark, sf, n):
    k = _W2.constraint(_W2.query(spark, sf)).at_least
    far = index_distance([F.col("b1"), F.col("b2")])
    return _cells(spark, sf).where(F.col("n1") >= k).orderBy("total", far, "b1", "b2").limit(n)


QUERIES["op_topk_cells"] = (lambda spark, sf: _best(spark, sf, 10), _OK + "10")
QUERIES["op_topk_winner"] = (lambda spark, sf: _best(spark, sf, 1), _OK + "1")


@QUERIES.query(
    "op_topk_md5_sample",
    "SELECT o_orderkey, o_orderpriority FROM orders ORDER BY md5('7|' || o_orderkey::VARCHAR), o_orderkey::VARCHAR LIMIT 500",
)
def op_topk_md5_sample(spark, sf):
    orders = table(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    return uniform_sample(orders, 500, 7, [F.col("o_orderkey")])


@QUERIES.query(
    "op_sort_visit_order",
    f"WITH {entries_sql(_W2, 8)} SELECT b1, b2, row_number() OVER (ORDER BY b1 * b1 + b2 * b2, b1, b2)::INTEGER AS place, n FROM (SELECT b1, b2, count(*) AS n FROM entry GROUP BY 1, 2)",
)
def op_sort_visit_order(spark, sf):
    """The cells that rows enter at, in visit order."""
    from pyspark.sql import Window

    far = index_distance([F.col("b1"), F.col("b2")])
    cells = cells_entered(spark, sf).withColumn("g", F.lit(0))
    return cells.select("b1", "b2", F.row_number().over(Window.partitionBy("g").orderBy(far, "b1", "b2")).alias("place"), "n")
