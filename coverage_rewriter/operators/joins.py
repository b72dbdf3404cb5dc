"""Joins: physical kinds, cells against rows, and joins over time."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..plans.domain import axes
from ..plans.grid import all_cells, entry_rows, grid_histogram
from ..plans.model import CoverageConstraint
from ..plans.rewrite import rewrite_for_coverage
from ..plans.sampling import join_sample, universe_sample
from ..sources.tables import table
from ..workloads import WORKLOADS, entries_sql, grid_sql, winner_sql
from .registry import Registry

QUERIES = Registry()
_W2, _J2 = WORKLOADS["w2"], WORKLOADS["j2"]
_STAR_COUNT = (
    f"SELECT r_name, count(*) AS n FROM {_J2.base_sql} WHERE l_quantity < 10 AND o_totalprice < 100000 GROUP BY 1"
)


@QUERIES.query("op_join_star", _STAR_COUNT)
def op_join_star(spark, sf):
    return _J2.query(spark, sf).original().groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


def _line_orders(spark, sf, hint):
    li = table(spark, sf, "lineitem").select("l_orderkey", "l_quantity")
    orders = table(spark, sf, "orders").select("o_orderkey", "o_orderpriority")
    joined = li.join(orders.hint(hint), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


_LINE_ORDERS = (
    "SELECT o_orderpriority, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"
)
QUERIES["op_join_sortmerge"] = (lambda spark, sf: _line_orders(spark, sf, "merge"), _LINE_ORDERS)


@QUERIES.query("op_join_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_join_shuffle_hash(spark, sf):
    customers = table(spark, sf, "customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash")
    joined = table(spark, sf, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey"))
    return joined.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_join_theta_cells", f"WITH {grid_sql(_W2, 8)} SELECT * FROM grid")
def op_join_theta_cells(spark, sf):
    """Cells against entry vectors by dominance: the histogram, at most a row per cell, is
    the side that meets the cells, never the table."""
    query = _W2.query(spark, sf)
    ax = axes(query, 8)
    hist = grid_histogram(query, [CoverageConstraint("R", 0)], ax).withColumnsRenamed({"b1": "h1", "b2": "h2", "total": "t", "n1": "s"})
    cells = all_cells(spark, [a.points for a in ax])
    met = cells.join(hist, (F.col("h1") <= F.col("b1")) & (F.col("h2") <= F.col("b2")), "left")
    return met.groupBy("b1", "b2").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("total"), F.coalesce(F.sum("s"), F.lit(0)).alias("n1"))


@QUERIES.query(
    "op_join_range_bins",
    "WITH t AS (SELECT unnest(range(10)) AS i) SELECT i::INTEGER AS i, count(*) AS n FROM events JOIN t ON value >= i * 20 AND value < (i + 1) * 20 GROUP BY 1",
)
def op_join_range_bins(spark, sf):
    """Values to threshold intervals: an equi-join on the bin replaces the range condition."""
    bins = spark.range(10).select(F.col("id").cast("int").alias("i"), (F.col("id") * 20.0).alias("lo"), ((F.col("id") + 1) * 20.0).alias("hi"))
    events = table(spark, sf, "events").select("value", F.floor(F.col("value") / 20).cast("int").alias("i"))
    joined = events.join(bins, "i").where("value >= lo AND value < hi")
    return joined.groupBy("i").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_join_semi",
    "SELECT c_mktsegment, count(*) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice < 100000) GROUP BY 1",
)
def op_join_semi(spark, sf):
    inside = table(spark, sf, "orders").where("o_totalprice < 100000D")
    kept = table(spark, sf, "customer").join(inside, F.col("o_custkey") == F.col("c_custkey"), "left_semi")
    return kept.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_join_anti_orders",
    "SELECT c_mktsegment, count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) GROUP BY 1",
)
def op_join_anti_orders(spark, sf):
    kept = table(spark, sf, "customer").join(table(spark, sf, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti")
    return kept.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_join_left_densify",
    f"WITH {entries_sql(_W2, 8)}, h AS (SELECT b1, b2, count(*) AS total FROM entry GROUP BY 1, 2) "
    "SELECT b1, b2, coalesce(total, 0) AS total FROM (SELECT * FROM (SELECT unnest(range(8))::INTEGER AS b1), (SELECT unnest(range(8))::INTEGER AS b2)) LEFT JOIN h USING (b1, b2)",
)
def op_join_left_densify(spark, sf):
    query = _W2.query(spark, sf)
    ax = axes(query, 8)
    hist = grid_histogram(query, [], ax)
    return all_cells(spark, [a.points for a in ax]).join(hist, ["b1", "b2"], "left").fillna(0, ["total"])


@QUERIES.query(
    "op_join_full_diff",
    f"WITH win AS ({winner_sql(_W2, 8)}), bounds AS (SELECT min(l_quantity) AS q, min(l_extendedprice) AS p FROM lineitem), "
    "a AS (SELECT l_returnflag AS s, count(*) AS before FROM lineitem WHERE l_quantity > 42 AND l_extendedprice > 85000 GROUP BY 1), "
    "b AS (SELECT l_returnflag AS s, count(*) AS after FROM lineitem, win, bounds WHERE l_quantity > (42::DOUBLE - (greatest(42 - q, 0) / 8::DOUBLE) * b1::DOUBLE) "
    "AND l_extendedprice > (85000::DOUBLE - (greatest(85000 - p, 0) / 8::DOUBLE) * b2::DOUBLE) GROUP BY 1) "
    "SELECT s, coalesce(before, 0) AS before, coalesce(after, 0) AS after FROM a FULL JOIN b USING (s)",
)
def op_join_full_diff(spark, sf):
    query = _W2.query(spark, sf)
    result = rewrite_for_coverage(query, [_W2.constraint(query)], bins=8)
    old = query.original().groupBy(F.col("l_returnflag").alias("s")).agg(F.count(F.lit(1)).alias("before"))
    new = result.dataframe().groupBy(F.col("l_returnflag").alias("s")).agg(F.count(F.lit(1)).alias("after"))
    return old.join(new, "s", "full_outer").fillna(0, ["before", "after"])


@QUERIES.query(
    "op_join_asof",
    "SELECT p.event_id, coalesce(max_by(v.event_id, (v.ts, v.event_id)), -1) AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') AS p "
    "LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') AS v ON v.user_id = p.user_id AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id)) GROUP BY 1",
)
def op_join_asof(spark, sf):
    """Each purchase with the user's last view before it: one shuffle and one sort, no join."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(before)
    events = table(spark, sf, "events").where(F.col("event_type").isin("view", "purchase"))
    return events.withColumn("view_id", seen).where("event_type = 'purchase'").select("event_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


@QUERIES.query(
    "op_join_interval",
    "SELECT count(*) AS n FROM events AS e JOIN events AS x ON x.user_id = e.user_id AND x.event_type = 'error' AND e.event_type <> 'error' "
    "AND e.ts >= x.ts AND e.ts <= x.ts + INTERVAL 1 HOUR",
)
def op_join_interval(spark, sf):
    """Events within an hour after an error of the same user."""
    events = table(spark, sf, "events").select("user_id", "ts", "event_type")
    errors = events.where("event_type = 'error'").select(F.col("user_id").alias("u"), F.col("ts").alias("t"))
    near = (F.col("user_id") == F.col("u")) & (F.col("ts") >= F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("INTERVAL 1 HOUR"))
    return events.where("event_type <> 'error'").join(errors, near).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_join_sample_fk", "SELECT least(2000, count(*)) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def op_join_sample_fk(spark, sf):
    """A sample of the fact table, joined, is a sample of the join of equal size."""
    orders = table(spark, sf, "orders")
    return join_sample(table(spark, sf, "lineitem"), [(orders, "l_orderkey", "o_orderkey")], 2000).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_join_sample_universe",
    "WITH l AS (SELECT l_orderkey FROM lineitem WHERE substr(md5('0|' || l_orderkey::VARCHAR), 1, 8) < '19999999'), "
    "o AS (SELECT o_orderkey FROM orders WHERE substr(md5('0|' || o_orderkey::VARCHAR), 1, 8) < '19999999') "
    "SELECT count(*) AS n FROM l JOIN o ON l_orderkey = o_orderkey",
)
def op_join_sample_universe(spark, sf):
    li = universe_sample(table(spark, sf, "lineitem").select("l_orderkey"), "l_orderkey", 0.1)
    orders = universe_sample(table(spark, sf, "orders").select("o_orderkey"), "o_orderkey", 0.1)
    return li.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_join_preaggregated",
    f"WITH {entries_sql(_J2, 8)} SELECT s, b1, b2, count(*) AS total FROM entry GROUP BY 1, 2, 3",
)
def op_join_preaggregated(spark, sf):
    """Histogram of a join with the entry index pushed next to its table: the fact table is
    counted by (key, index) before the join, so only counts are shuffled."""
    query = _J2.query(spark, sf)
    q, o = axes(query, 8)
    from ..functions.columns import entry_index

    li, orders = table(spark, sf, "lineitem"), table(spark, sf, "orders")
    index = lambda df, a: entry_index(a.predicate.axis(df), a.predicate.op, a.predicate.value, a.step, a.points)
    fact = li.select("l_orderkey", index(li, q).alias("b1")).where("b1 IS NOT NULL").groupBy("l_orderkey", "b1").agg(F.count(F.lit(1)).alias("c"))
    keys = orders.select("o_orderkey", "o_custkey", index(orders, o).alias("b2")).where("b2 IS NOT NULL")
    dims = (
        table(spark, sf, "customer")
        .join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(table(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
        .select("c_custkey", F.col("r_name").alias("s"))
    )
    joined = fact.join(keys, F.col("l_orderkey") == F.col("o_orderkey")).join(dims, F.col("o_custkey") == F.col("c_custkey"))
    return joined.groupBy("s", "b1", "b2").agg(F.sum("c").alias("total"))


@QUERIES.query("op_join_entry_star", f"WITH {entries_sql(_J2, 8)} SELECT s, count(*) AS n FROM entry GROUP BY 1")
def op_join_entry_star(spark, sf):
    query = _J2.query(spark, sf)
    return entry_rows(query, axes(query, 8)).groupBy("s").agg(F.count(F.lit(1)).alias("n"))
