"""Scalar functions that the methods stand on, each as a query."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.columns import dominates, entry_index, index_distance, micros, pack_cell, relaxation, unpack_cell
from ..plans.domain import axes
from ..plans.grid import entry_rows, grid_histogram
from ..plans.model import CoverageConstraint, CoverageQuery, RelaxablePredicate, ordinal
from ..sources.tables import table
from ..workloads import WORKLOADS, entries_sql
from .registry import Registry

QUERIES = Registry()
_W2 = WORKLOADS["w2"]
#: The cells that rows enter at, with their numbers of rows.
_CELLS_SQL = f"WITH {entries_sql(_W2, 8)} SELECT {{}}, count(*) AS n FROM entry GROUP BY b1, b2"


def cells_entered(spark, sf, bins=8):
    """(b1, b2, n): the cells of w2 that rows of the table enter at, and how many do."""
    query = _W2.query(spark, sf)
    return entry_rows(query, axes(query, bins)).groupBy("b1", "b2").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_scalar_entry_index", "SELECT i::INTEGER AS i, count(*) AS n FROM (SELECT len(list_filter(range(5), lambda j: NOT (l_discount <= (0.02::DOUBLE + 0.02::DOUBLE * j::DOUBLE)))) AS i FROM lineitem) WHERE i < 5 GROUP BY 1")
def op_scalar_entry_index(spark, sf):
    index = entry_index(F.col("l_discount"), "<=", 0.02, 0.02, 5)
    return table(spark, sf, "lineitem").select(index.alias("i")).where("i IS NOT NULL").groupBy("i").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_scalar_distance",
    _CELLS_SQL.format("b1, b2, (b1 * b1 + b2 * b2)::BIGINT AS sq, round(sqrt(b1 * b1 + b2 * b2), 6) AS dist, greatest(b1, b2) AS linf"),
)
def op_scalar_distance(spark, sf):
    sq = index_distance([F.col("b1"), F.col("b2")])
    return cells_entered(spark, sf).select("b1", "b2", sq.alias("sq"), F.round(F.sqrt(sq), 6).alias("dist"), F.greatest("b1", "b2").alias("linf"), "n")


@QUERIES.query(
    "op_scalar_relaxation",
    "SELECT l_returnflag, round((n - m)::DOUBLE / nullif(m, 0), 6) AS r FROM (SELECT l_returnflag, count(*) AS n, count(*) FILTER (l_quantity > 42) AS m FROM lineitem GROUP BY 1)",
)
def op_scalar_relaxation(spark, sf):
    counts = table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("l_quantity") > 42).alias("m"))
    return counts.select("l_returnflag", relaxation(F.col("n"), F.col("m")).alias("r"))


@QUERIES.query(
    "op_scalar_pack_cell",
    _CELLS_SQL.format("(b1 | (b2 << 4))::BIGINT AS cell, b1 AS u1, b2 AS u2"),
)
def op_scalar_pack_cell(spark, sf):
    """The cells that rows enter at, counted packed and unpacked again."""
    query = _W2.query(spark, sf)
    packed = entry_rows(query, axes(query, 8)).select(pack_cell([F.col("b1"), F.col("b2")], 4).alias("cell"))
    u1, u2 = unpack_cell(F.col("cell"), 2, 4)
    return packed.groupBy("cell").agg(F.count(F.lit(1)).alias("n")).select("cell", u1.alias("u1"), u2.alias("u2"), "n")


@QUERIES.query(
    "op_scalar_date_axis",
    "SELECT strftime(o_orderdate, '%Y-%m') AS month, min(epoch_us(o_orderdate)) AS lo, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE)) AS days, count(*) AS n FROM orders GROUP BY 1",
)
def op_scalar_date_axis(spark, sf):
    orders = table(spark, sf, "orders")
    us = micros(F.col("o_orderdate"), orders.schema["o_orderdate"].dataType)
    return orders.groupBy(F.date_format(F.col("o_orderdate").cast("date"), "yyyy-MM").alias("month")).agg(
        F.min(us).alias("lo"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long")).alias("days"), F.count(F.lit(1)).alias("n")
    )


@QUERIES.query(
    "op_scalar_string_axis",
    "SELECT lang, max(length(text)) AS longest, sum(len(string_split(text, ' ')))::BIGINT AS words, max(md5(source)) AS m, min(regexp_extract(source, '[0-9]+')) AS num, min(lower(substr(source, 1, 3))) AS pre FROM documents GROUP BY 1",
)
def op_scalar_string_axis(spark, sf):
    return table(spark, sf, "documents").groupBy("lang").agg(
        F.max(F.length("text")).cast("long").alias("longest"),
        F.sum(F.size(F.split("text", " "))).alias("words"),
        F.max(F.md5("source")).alias("m"),
        F.min(F.regexp_extract("source", "[0-9]+", 0)).alias("num"),
        F.min(F.lower(F.substring("source", 1, 3))).alias("pre"),
    )


@QUERIES.query(
    "op_scalar_dominance",
    _CELLS_SQL.format("b1, b2, b1 >= 3 AND b2 >= 2 AS above, b1 <= 3 AND b2 <= 2 AS below"),
)
def op_scalar_dominance(spark, sf):
    cell, corner = F.array("b1", "b2"), F.array(F.lit(3), F.lit(2))
    return cells_entered(spark, sf).select("b1", "b2", dominates(cell, corner).alias("above"), dominates(corner, cell).alias("below"), "n")


_PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]


@QUERIES.query("op_scalar_ordinal_axis", "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderpriority <= '2-HIGH' GROUP BY 1")
def op_scalar_ordinal_axis(spark, sf):
    """An ordinal string attribute as an axis of ranks."""
    query = CoverageQuery(table(spark, sf, "orders"), [RelaxablePredicate(ordinal("o_orderpriority", _PRIORITIES), "<=", 2.0)], "o_orderstatus")
    return query.original().groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query(
    "op_scalar_count_map",
    f"WITH {entries_sql(_W2, 8)} SELECT s, sum(n)::BIGINT AS n FROM (SELECT b1, b2, s, count(*) AS n FROM entry GROUP BY 1, 2, 3) WHERE s IN ('A', 'R') GROUP BY 1",
)
def op_scalar_count_map(spark, sf):
    """Per-value counts of a cell as a map, and back to rows."""
    query = _W2.query(spark, sf)
    hist = grid_histogram(query, [CoverageConstraint("A", 0), CoverageConstraint("R", 0)], axes(query, 8))
    maps = hist.select(F.map_from_arrays(F.array(F.lit("A"), F.lit("R")), F.array("n1", "n2")).alias("m"))
    flat = maps.select(F.explode(F.map_entries("m")).alias("e")).select(F.col("e.key").alias("s"), F.col("e.value").alias("n"))
    return flat.where("n > 0").groupBy("s").agg(F.sum("n").alias("n"))


@QUERIES.query(
    "op_scalar_json_axis", "SELECT event_type, count(*) AS n FROM events WHERE json_extract_string(props, '$.k')::INTEGER < 20 GROUP BY 1"
)
def op_scalar_json_axis(spark, sf):
    query = CoverageQuery(table(spark, sf, "events"), [RelaxablePredicate("CAST(get_json_object(props, '$.k') AS INT)", "<", 20.0)], "event_type")
    return query.original().groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_scalar_decimal_axis", "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal::DECIMAL(12, 2) < 1000 GROUP BY 1")
def op_scalar_decimal_axis(spark, sf):
    query = CoverageQuery(table(spark, sf, "customer"), [RelaxablePredicate("CAST(c_acctbal AS DECIMAL(12,2))", "<", 1000.0)], "c_mktsegment")
    return query.original().groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_scalar_array_axis", "SELECT label, count(*) AS n FROM embeddings WHERE embedding[1] < 0.0 GROUP BY 1")
def op_scalar_array_axis(spark, sf):
    query = CoverageQuery(table(spark, sf, "embeddings"), [RelaxablePredicate("embedding[0]", "<", 0.0)], "label")
    return query.original().groupBy("label").agg(F.count(F.lit(1)).alias("n"))
