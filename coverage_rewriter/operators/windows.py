"""Windows over cells and rows."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.columns import index_distance
from ..plans.domain import axes
from ..plans.grid import cumulative_grid_df, grid_histogram
from ..plans.model import CoverageConstraint
from ..sources.tables import table
from ..workloads import WORKLOADS, grid_sql
from .registry import Registry

QUERIES = Registry()
_W2 = WORKLOADS["w2"]


def _cells(spark, sf, name="w2", bins=8):
    w = WORKLOADS[name]
    query = w.query(spark, sf)
    ax = axes(query, bins)
    return cumulative_grid_df(grid_histogram(query, [CoverageConstraint(w.value, 0)], ax), [a.points for a in ax], 1)


@QUERIES.query("op_window_prefix_sum", f"WITH {grid_sql(_W2, 16)} SELECT * FROM grid")
def op_window_prefix_sum(spark, sf):
    return _cells(spark, sf, bins=16)




@QUERIES.query(
    "op_window_rank_cells",
    "WITH c AS ("
    + " UNION ALL ".join(f"SELECT '{n}' AS w, * FROM (WITH {grid_sql(WORKLOADS[n], 8)} SELECT * FROM grid)" for n in ("w2", "e2"))
    + ") SELECT w, b1, b2, row_number() OVER (PARTITION BY w ORDER BY total, b1 * b1 + b2 * b2, b1, b2)::INTEGER AS rn, "
    "rank() OVER (PARTITION BY w ORDER BY total)::INTEGER AS rk, dense_rank() OVER (PARTITION BY w ORDER BY b1 * b1 + b2 * b2)::INTEGER AS dr FROM c",
)
def op_window_rank_cells(spark, sf):
    both = _cells(spark, sf, "w2").withColumn("w", F.lit("w2")).unionByName(_cells(spark, sf, "e2").withColumn("w", F.lit("e2")))
    far, part = index_distance([F.col("b1"), F.col("b2")]), Window.partitionBy("w")
    return both.select(
        "w", "b1", "b2",
        F.row_number().over(part.orderBy("total", far, "b1", "b2")).alias("rn"),
        F.rank().over(part.orderBy("total")).alias("rk"),
        F.dense_rank().over(part.orderBy(far)).alias("dr"),
    )


@QUERIES.query(
    "op_window_lag_monotone",
    f"WITH {grid_sql(_W2, 16)} SELECT b1, b2, coalesce(total - lag(total) OVER (PARTITION BY b2 ORDER BY b1), 0)::BIGINT AS rise FROM grid",
)
def op_window_lag_monotone(spark, sf):
    rise = F.col("total") - F.lag("total").over(Window.partitionBy("b2").orderBy("b1"))
    return _cells(spark, sf, bins=16).select("b1", "b2", F.coalesce(rise, F.lit(0)).alias("rise"))


@QUERIES.query(
    "op_window_running_coverage",
    "SELECT l_quantity, l_returnflag, sum(n) OVER (PARTITION BY l_returnflag ORDER BY l_quantity DESC)::BIGINT AS covered "
    "FROM (SELECT l_quantity, l_returnflag, count(*) AS n FROM lineitem WHERE l_extendedprice > 85000 GROUP BY 1, 2)",
)
def op_window_running_coverage(spark, sf):
    """Rows of each value as one bound loosens; counted per bound before the window."""
    counts = table(spark, sf, "lineitem").where("l_extendedprice > 85000D").groupBy("l_quantity", "l_returnflag").agg(F.count(F.lit(1)).alias("n"))
    loosening = Window.partitionBy("l_returnflag").orderBy(F.col("l_quantity").desc())
    return counts.select("l_quantity", "l_returnflag", F.sum("n").over(loosening).alias("covered"))


@QUERIES.query(
    "op_window_ntile",
    "SELECT event_type, tile, count(*) AS n, min(value) AS lo FROM (SELECT event_type, value, ntile(8) OVER (PARTITION BY event_type ORDER BY value, event_id)::INTEGER AS tile FROM events) GROUP BY 1, 2",
)
def op_window_ntile(spark, sf):
    tile = F.ntile(8).over(Window.partitionBy("event_type").orderBy("value", "event_id"))
    return table(spark, sf, "events").withColumn("tile", tile).groupBy("event_type", "tile").agg(F.count(F.lit(1)).alias("n"), F.min("value").alias("lo"))


@QUERIES.query(
    "op_window_first_feasible",
    f"WITH {grid_sql(_W2, 16)}, k AS (SELECT (n1 * 125 + 99) // 100 AS k FROM grid WHERE b1 = 0 AND b2 = 0) SELECT b1, min(b2) AS first FROM grid, k WHERE n1 >= k GROUP BY 1",
)
def op_window_first_feasible(spark, sf):
    query = _W2.query(spark, sf)
    k = _W2.constraint(query).at_least
    ok = _cells(spark, sf, bins=16).where(F.col("n1") >= k)
    place = F.row_number().over(Window.partitionBy("b1").orderBy("b2"))
    return ok.withColumn("place", place).where("place = 1").select("b1", F.col("b2").alias("first"))
