"""Set and bag operations between queries and rewritings."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans.rewrite import rewrite_for_coverage
from ..sources.tables import table
from ..workloads import WORKLOADS, bounds_sql, steps_sql, winner_sql
from .registry import Registry

QUERIES = Registry()
_W2 = WORKLOADS["w2"]
_KEYS = ["l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_returnflag"]
_NEW = "l_quantity > (42.0::DOUBLE - s1 * b1::DOUBLE) AND l_extendedprice > (85000.0::DOUBLE - s2 * b2::DOUBLE)"
_OLD = "l_quantity > 42 AND l_extendedprice > 85000"
_HEAD = f"WITH win AS ({winner_sql(_W2, 32)}), bounds AS ({bounds_sql(_W2)}), steps AS ({steps_sql(_W2, 32)})"


def _both(spark, sf):
    query = _W2.query(spark, sf)
    result = rewrite_for_coverage(query, [_W2.constraint(query)])
    return query.original().select(*_KEYS), result.dataframe().select(*_KEYS)


@QUERIES.query("op_set_gained", f"{_HEAD} SELECT {', '.join(_KEYS)} FROM lineitem, win, steps WHERE {_NEW} EXCEPT ALL SELECT {', '.join(_KEYS)} FROM lineitem WHERE {_OLD}")
def op_set_gained(spark, sf):
    old, new = _both(spark, sf)
    return new.exceptAll(old)


@QUERIES.query("op_set_containment", f"SELECT count(*) AS n FROM lineitem WHERE {_OLD}")
def op_set_containment(spark, sf):
    old, new = _both(spark, sf)
    return old.intersectAll(new).agg(F.count(F.lit(1)).alias("n"))


@QUERIES.query("op_set_union_sources", "SELECT DISTINCT c_nationkey AS nation FROM customer UNION SELECT s_nationkey FROM supplier")
def op_set_union_sources(spark, sf):
    a = table(spark, sf, "customer").select(F.col("c_nationkey").alias("nation"))
    return a.unionByName(table(spark, sf, "supplier").select(F.col("s_nationkey").alias("nation"))).distinct()


@QUERIES.query("op_set_except", "SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 42 EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity <= 42")
def op_set_except(spark, sf):
    li = table(spark, sf, "lineitem")
    return li.where("l_quantity > 42D").select(F.col("l_partkey").alias("k")).subtract(li.where("l_quantity <= 42D").select("l_partkey"))


@QUERIES.query("op_set_intersect", "SELECT l_suppkey AS k FROM lineitem WHERE l_quantity > 42 INTERSECT SELECT s_suppkey FROM supplier WHERE s_acctbal > 0")
def op_set_intersect(spark, sf):
    a = table(spark, sf, "lineitem").where("l_quantity > 42D").select(F.col("l_suppkey").alias("k"))
    return a.intersect(table(spark, sf, "supplier").where("s_acctbal > 0D").select("s_suppkey"))
