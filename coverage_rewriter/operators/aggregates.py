"""Aggregates: coverage counts, violations, extremes, and counts over several attributes."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans.domain import axes
from ..plans.grid import grid_histogram
from ..plans.model import CoverageConstraint
from ..sources.tables import table
from ..workloads import WORKLOADS, entries_sql
from .registry import Registry

QUERIES = Registry()
_W2 = WORKLOADS["w2"]

#: (table, sensitive attribute) pairs of the data.
SENSITIVE = (
    ("lineitem", "l_returnflag"), ("labels", "toxic"), ("documents", "lang"), ("events", "event_type"), ("region", "r_name"),
    ("customer", "c_mktsegment"), ("orders", "o_orderpriority"), ("conversations", "role"), ("part", "p_brand"),
)


@QUERIES.query(
    "op_agg_count_by_value",
    " UNION ALL ".join(f"SELECT '{t}' AS tab, {c}::VARCHAR AS value, count(*) AS n FROM {t} GROUP BY 2" for t, c in SENSITIVE),
)
def op_agg_count_by_value(spark, sf):
    out = None
    for t, c in SENSITIVE:
        one = table(spark, sf, t).groupBy(F.col(c).cast("string").alias("value")).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("tab"), "value", "n")
        out = one if out is None else out.unionByName(one)
    return out


@QUERIES.query(
    "op_agg_partial_final",
    f"WITH {entries_sql(_W2, 16)} SELECT b1, b2, count(*) AS total, count(*) FILTER (s = 'R') AS n1, count(*) FILTER (s = 'A') AS n2 FROM entry GROUP BY 1, 2",
)
def op_agg_partial_final(spark, sf):
    query = _W2.query(spark, sf)
    return grid_histogram(query, [CoverageConstraint("R", 0), CoverageConstraint("A", 0)], axes(query, 16))


@QUERIES.query(
    "op_agg_having_violations",
    "SELECT lang, count(*) AS n FROM documents JOIN labels USING (doc_id) WHERE toxic = 1 GROUP BY 1 HAVING count(*) < 20",
)
def op_agg_having_violations(spark, sf):
    joined = table(spark, sf, "documents").join(table(spark, sf, "labels"), "doc_id").where("toxic = 1")
    return joined.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).where("n < 20")


@QUERIES.query("op_agg_distinct_values", "SELECT count(DISTINCT p_brand) AS n FROM part")
def op_agg_distinct_values(spark, sf):
    return table(spark, sf, "part").agg(F.countDistinct("p_brand").alias("n"))


@QUERIES.query("op_agg_approx_distinct")
def op_agg_approx_distinct(spark, sf):
    return table(spark, sf, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.01).alias("n"))


@QUERIES.query(
    "op_agg_minmax",
    "SELECT min(l_quantity) AS q0, max(l_quantity) AS q1, min(l_extendedprice) AS p0, max(l_extendedprice) AS p1, min(l_discount) AS d0, max(l_discount) AS d1 FROM lineitem",
)
def op_agg_minmax(spark, sf):
    return table(spark, sf, "lineitem").agg(
        *[f(c).alias(f"{n}{i}") for n, c in (("q", "l_quantity"), ("p", "l_extendedprice"), ("d", "l_discount")) for i, f in enumerate((F.min, F.max))]
    )


@QUERIES.query(
    "op_agg_percentile",
    "SELECT round(quantile_cont(value, 0.25), 6) AS q25, round(quantile_cont(value, 0.5), 6) AS q50, round(quantile_cont(value, 0.75), 6) AS q75 FROM events",
)
def op_agg_percentile(spark, sf):
    q = lambda p: F.round(F.percentile("value", F.lit(p)), 6).alias(f"q{int(p * 100)}")
    return table(spark, sf, "events").agg(q(0.25), q(0.5), q(0.75))


@QUERIES.query("op_agg_percentile_approx")
def op_agg_percentile_approx(spark, sf):
    return table(spark, sf, "events").agg(F.percentile_approx("value", F.array(F.lit(0.5), F.lit(0.9)), 10_000).alias("q"))


_FLAGS = "coalesce(l_returnflag, '*') AS f, coalesce(l_linestatus, '*') AS s, count(*) AS n FROM lineitem"


def _flags(grouped):
    counted = grouped.agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.coalesce("l_returnflag", F.lit("*")).alias("f"), F.coalesce("l_linestatus", F.lit("*")).alias("s"), "n")


@QUERIES.query("op_agg_rollup", f"SELECT {_FLAGS} GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def op_agg_rollup(spark, sf):
    return _flags(table(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus"))


@QUERIES.query("op_agg_cube", f"SELECT {_FLAGS} GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_agg_cube(spark, sf):
    return _flags(table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus"))


@QUERIES.query("op_agg_grouping_sets", f"SELECT {_FLAGS} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def op_agg_grouping_sets(spark, sf):
    li = table(spark, sf, "lineitem")
    return _flags(li.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus"))


@QUERIES.query(
    "op_agg_pivot",
    f"WITH {entries_sql(_W2, 8)} SELECT b1, b2, count(*) FILTER (s = 'A') AS a, count(*) FILTER (s = 'N') AS n, count(*) FILTER (s = 'R') AS r FROM entry GROUP BY 1, 2",
)
def op_agg_pivot(spark, sf):
    from ..plans.grid import entry_rows

    query = _W2.query(spark, sf)
    rows = entry_rows(query, axes(query, 8))
    wide = rows.groupBy("b1", "b2").pivot("s", ["A", "N", "R"]).agg(F.count(F.lit(1)))
    return wide.select("b1", "b2", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("A", "N", "R")])


@QUERIES.query("op_agg_sort", "SELECT lang, max(source) AS top, min(text) AS low FROM documents GROUP BY 1")
def op_agg_sort(spark, sf):
    """Maxima of strings have no fixed width: Spark aggregates them over sorted groups."""
    return table(spark, sf, "documents").groupBy("lang").agg(F.max("source").alias("top"), F.min("text").alias("low"))
