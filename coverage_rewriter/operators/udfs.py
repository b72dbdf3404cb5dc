"""Python extension points; none is on a hot path."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.udtf import UserDefinedTableFunction

from ..plans.domain import axes
from ..plans.grid import CumulativeGrid, grid_histogram
from ..plans.model import CoverageConstraint
from ..plans.search import search_exhaustive
from ..workloads import WORKLOADS, entries_sql, winner_sql
from .registry import Registry
from .scalars import cells_entered
from .windows import _cells

QUERIES = Registry()


@QUERIES.query(
    "op_udf_cell_dominance",
    f"WITH {entries_sql(WORKLOADS['w2'], 8)} SELECT b1, b2, b1 >= 3 AND b2 >= 2 AS above, count(*) AS n FROM entry GROUP BY b1, b2",
)
def op_udf_cell_dominance(spark, sf):
    @F.pandas_udf("boolean")
    def above(a: pd.Series, b: pd.Series) -> pd.Series:
        return (a >= 3) & (b >= 2)

    return cells_entered(spark, sf).select("b1", "b2", above("b1", "b2").alias("above"), "n")


@QUERIES.query(
    "op_udaf_winner",
    " UNION ALL ".join(f"SELECT '{n}' AS w, total FROM ({winner_sql(WORKLOADS[n], 8)})" for n in ("w2", "e2")),
)
def op_udaf_winner(spark, sf):
    """Grouped aggregate over cells: the least feasible size per workload."""

    @F.pandas_udf("long")
    def least(total: pd.Series, n1: pd.Series, k: pd.Series) -> int:
        return int(total[n1 >= k].min())

    parts = []
    for n in ("w2", "e2"):
        w = WORKLOADS[n]
        k = w.constraint(w.query(spark, sf)).at_least
        parts.append(_cells(spark, sf, n).withColumns({"w": F.lit(n), "k": F.lit(k)}))
    return parts[0].unionByName(parts[1]).groupBy("w").agg(least("total", "n1", "k").alias("total"))


class GridCells:
    """Cells of a d-dimensional grid of n points per axis, for SQL users."""

    def eval(self, n: int, d: int):
        cell = [0] * d
        for i in range(n**d):
            for j in range(d - 1, -1, -1):
                i, cell[j] = divmod(i, n)
            yield (list(cell),)


def register_udtf(spark) -> UserDefinedTableFunction:
    made = F.udtf(GridCells, returnType="cell: array<int>")
    spark.udtf.register("grid_cells", made)
    return made


@QUERIES.query(
    "op_udtf_grid_cells",
    f"WITH {entries_sql(WORKLOADS['w2'], 4)} SELECT g.b1, g.b2, count(entry.b1) AS n FROM (SELECT * FROM (SELECT unnest(range(4))::INTEGER AS b1), (SELECT unnest(range(4))::INTEGER AS b2)) AS g "
    "LEFT JOIN entry ON g.b1 = entry.b1 AND g.b2 = entry.b2 GROUP BY 1, 2",
)
def op_udtf_grid_cells(spark, sf):
    """Every cell of a grid, with the number of rows that enter at it."""
    register_udtf(spark)
    cells = spark.sql("SELECT cell[0] AS b1, cell[1] AS b2 FROM grid_cells(4, 2)")
    return cells.join(cells_entered(spark, sf, 4), ["b1", "b2"], "left").fillna(0, ["n"])


_MANY = ("w2", "f2", "e2", "d2")


@QUERIES.query(
    "op_solve_many",
    " UNION ALL ".join(f"SELECT '{n}' AS w, b1, b2, total, n1 FROM ({winner_sql(WORKLOADS[n], 32)})" for n in _MANY),
)
def op_solve_many(spark, sf):
    """Many rewritings at once: a histogram is a group, and groups are solved in parallel."""
    parts = None
    for n in _MANY:
        w = WORKLOADS[n]
        query = w.query(spark, sf)
        ax = axes(query, 32)
        hist = grid_histogram(query, [CoverageConstraint(w.value, 0)], ax)
        hist = hist.withColumns({"w": F.lit(n), "k": F.lit(w.constraint(query).at_least)})
        parts = hist if parts is None else parts.unionByName(hist)

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        arrays = []
        for c in ("total", "n1"):
            a = np.zeros((32, 32), np.int64)
            np.add.at(a, (rows["b1"].to_numpy(), rows["b2"].to_numpy()), rows[c].to_numpy())
            arrays.append(a.cumsum(0).cumsum(1))
        found = search_exhaustive(CumulativeGrid(arrays[0], arrays[1:]), [CoverageConstraint(None, int(rows["k"].iloc[0]))])
        if found.cell is None:
            return pd.DataFrame({"w": [], "b1": [], "b2": [], "total": [], "n1": []})
        return pd.DataFrame({"w": [rows["w"].iloc[0]], "b1": [found.cell[0]], "b2": [found.cell[1]], "total": [found.total], "n1": [found.counts[0]]})

    schema = T.StructType.fromDDL("w string, b1 int, b2 int, total long, n1 long")
    return parts.groupBy("w").applyInPandas(solve, schema)
