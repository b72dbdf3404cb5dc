"""The registered queries of the methods, variants, measures and experiments."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import experiments
from . import workloads as W
from .functions.columns import entry_index, entry_index_by_count, index_distance, relaxation
from .operators import aggregates, filters, joins, scalars, sets, sorts, udfs, windows
from .plans import measures, sampling
from .plans import search as S
from .plans.domain import attribute_bounds, axes
from .plans.estimate import CatalystStatsEstimator, GridEstimator
from .plans.grid import CumulativeGrid, coarsen, cumulative_grid_df, entry_rows, grid_histogram, index_names
from .plans.frontend import from_dataframe, from_sql
from .plans.model import ConstraintRegistry, CoverageConstraint, CoverageQuery, raised
from .plans.rewrite import RewriteResult, explain_rewrite, rewrite_for_coverage
from .streaming import queries as streams
from .workloads import WORKLOADS, Workload

Query = Callable[[SparkSession, str], DataFrame]
METHODS = ("baseline", "pruned", "stepwise", "exhaustive")
BINS = 32
_FOUND: dict[str, tuple[Query, str | None]] = {}


def add(name: str, fn: Query, sql: str | None = None) -> None:
    if name in _FOUND:
        raise ValueError(f"twice: {name}")
    _FOUND[name] = (fn, sql)


def solve(w: Workload, spark: SparkSession, sf: str, *, bins: int = BINS, percent: int | None = None, **options) -> RewriteResult:
    query = w.query(spark, sf)
    return rewrite_for_coverage(query, increase={w.value: w.percent if percent is None else percent}, bins=bins, **options)


def _histogram(w: Workload, spark: SparkSession, sf: str, bins: int = BINS):
    query = w.query(spark, sf)
    ax = axes(query, bins)
    return query, ax, grid_histogram(query, [CoverageConstraint(w.value, 0)], ax)


def _cells(w: Workload, spark: SparkSession, sf: str, bins: int = BINS) -> DataFrame:
    """Every candidate's counts, as a DataFrame."""
    _, ax, histogram = _histogram(w, spark, sf, bins)
    return cumulative_grid_df(histogram, [a.points for a in ax], 1)


def _with(w: Workload, select: str, bins: int = BINS, extra: str = "", percent: int | None = None) -> str:
    """SQL over the grid, the origin and the constraint's bound k."""
    percent = w.percent if percent is None else percent
    return (
        f"WITH {W.grid_sql(w, bins)}, origin AS ({W.origin_sql(len(w.axes))}), "
        f"bound AS (SELECT (n1 * {100 + percent} + 99) // 100 AS k FROM origin){extra} {select}"
    )


def _feasible(w: Workload, spark: SparkSession, sf: str, bins: int = BINS) -> DataFrame:
    query = w.query(spark, sf)
    return _cells(w, spark, sf, bins).where(F.col("n1") >= w.constraint(query).at_least)


def _local(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


# -- axes and grid ----------------------------------------------------------------------


def _grid_queries() -> None:
    for w in WORKLOADS.values():
        d = len(w.axes)

        def bounds(spark, sf, w=w):
            got = attribute_bounds(w.query(spark, sf))
            return _local(spark, [tuple(map(float, got))], ", ".join(f"e{j + 1} double" for j in range(len(got))))

        def thresholds(spark, sf, w=w):
            made = axes(w.query(spark, sf), BINS)
            rows = [(j + 1, i, t) for j, a in enumerate(made) for i, t in enumerate(a.thresholds())]
            return _local(spark, rows, "axis int, i int, threshold double")

        each = " UNION ALL ".join(
            f"SELECT {j + 1}::INTEGER AS axis, i::INTEGER AS i, {a.value!r}::DOUBLE {'+' if a.op[0] == '<' else '-'} s{j + 1} * i::DOUBLE AS threshold "
            f"FROM steps, (SELECT unnest(range({BINS})) AS i)"
            for j, a in enumerate(w.axes)
        )
        add(f"bounds_{w.name}", bounds, W.bounds_sql(w))
        add(f"thresholds_{w.name}", thresholds, f"WITH bounds AS ({W.bounds_sql(w)}), steps AS ({W.steps_sql(w, BINS)}) {each}")
        add(
            f"histogram_{w.name}",
            lambda spark, sf, w=w: _histogram(w, spark, sf)[2],
            f"WITH {W.entries_sql(w, BINS)} SELECT {W.names(d)}, count(*) AS total, count(*) FILTER (s = {w.value_sql}) AS n1 FROM entry GROUP BY {W.names(d)}",
        )
    for name in ("w2", "f2", "j2", "d2"):
        w = WORKLOADS[name]
        add(f"grid_{name}", lambda spark, sf, w=w: _cells(w, spark, sf), f"WITH {W.grid_sql(w, BINS)} SELECT * FROM grid")
    w2 = WORKLOADS["w2"]

    def rollup(spark, sf):
        return coarsen(_histogram(w2, spark, sf)[2], 2, 1).where(f"b1 < {BINS // 2} AND b2 < {BINS // 2}")

    add(
        "rollup_w2", rollup,
        f"WITH {W.entries_sql(w2, BINS // 2)} SELECT b1, b2, count(*) AS total, count(*) FILTER (s = 'R') AS n1 FROM entry GROUP BY b1, b2",
    )

    def direct(spark, sf):
        """Entry indexes in closed form against counting the thresholds that reject."""
        query = w2.query(spark, sf)
        ax = axes(query, BINS)
        rows = query.base.select(
            *[entry_index(a.predicate.axis(query.base), a.predicate.op, a.predicate.value, a.step, a.points).alias(f"c{j}") for j, a in enumerate(ax)],
            *[entry_index_by_count(a.predicate.axis(query.base), a.predicate.op, a.thresholds()).alias(f"r{j}") for j, a in enumerate(ax)],
        )
        return rows.agg(
            F.count_if(~F.col("c0").eqNullSafe(F.col("r0")) | ~F.col("c1").eqNullSafe(F.col("r1"))).alias("differ"), F.count(F.lit(1)).alias("n")
        )

    add("entry_index_forms_w2", direct, "SELECT 0::BIGINT AS differ, count(*) AS n FROM lineitem")


# -- decided regions --------------------------------------------------------------------


def _region_queries() -> None:
    for name in ("w2", "f2", "j2", "e2"):
        w = WORKLOADS[name]
        add(
            f"feasible_cells_{name}",
            lambda spark, sf, w=w: _feasible(w, spark, sf),
            _with(w, "SELECT grid.* FROM grid, bound WHERE n1 >= k"),
        )

        def frontier(spark, sf, w=w):
            """Feasible cells without a feasible neighbour one step below on any axis."""
            cells = _feasible(w, spark, sf)
            below = [cells.select((F.col("b1") + 1).alias("b1"), "b2"), cells.select("b1", (F.col("b2") + 1).alias("b2"))]
            return cells.join(below[0].union(below[1]), ["b1", "b2"], "left_anti").select("b1", "b2", "total", "n1")

        add(
            f"frontier_{name}", frontier,
            _with(
                w,
                "SELECT b1, b2, total, n1 FROM ok AS a WHERE NOT EXISTS (SELECT 1 FROM ok AS b WHERE b.b1 <= a.b1 AND b.b2 <= a.b2 AND (b.b1 < a.b1 OR b.b2 < a.b2))",
                extra=", ok AS (SELECT grid.* FROM grid, bound WHERE n1 >= k)",
            ),
        )

        def pruned(spark, sf, w=w):
            query = w.query(spark, sf)
            ks = [w.constraint(query)]
            counter = GridEstimator(query, ks, axes(query, BINS))
            counts = S._Counts(counter, ks, "cardinality")
            return counter.grid, counts

        def diagonal(spark, sf, pruned=pruned):
            grid, counts = pruned(spark, sf)
            found = S.prune_diagonal(counts.ok, grid.shape)
            rows = [("lock", *c) for c in found.locks] + [("none", *c) for c in found.dead]
            return _local(spark, rows, "kind string, b1 int, b2 int")

        def dimensional(spark, sf, pruned=pruned, keep="locks"):
            grid, counts = pruned(spark, sf)
            found = S.prune_dimensional(counts.ok, grid.shape)
            cells = sorted(set(found.locks if keep == "locks" else found.dead))
            return _local(spark, cells, "b1 int, b2 int")

        def live(spark, sf, pruned=pruned):
            grid, counts = pruned(spark, sf)
            a, b = S.prune_diagonal(counts.ok, grid.shape), S.prune_dimensional(counts.ok, grid.shape)
            space = S.LiveSpace(grid.shape)
            for c in a.locks + b.locks:
                space.drop_up(c)
                # a locking cell is still a candidate
            for c in a.dead + b.dead:
                space.drop_down(c)
            locks = set(S.antichain(a.locks + b.locks, True))
            rows = [(*map(int, c), True) for c in zip(*(~space.gone).nonzero())] + [(*c, False) for c in sorted(locks)]
            return _local(spark, rows, "b1 int, b2 int, undecided boolean")

        diag = ", dg AS (SELECT min(b1) AS l FROM grid, bound WHERE b1 = b2 AND n1 >= k)"
        firsts = (
            ", ok AS (SELECT grid.* FROM grid, bound WHERE n1 >= k), idx AS (SELECT unnest(range(32))::INTEGER AS i), "
            "fc AS (SELECT b1 AS i, min(b2) AS j FROM ok GROUP BY b1), fr AS (SELECT b2 AS i, min(b1) AS j FROM ok GROUP BY b2)"
        )
        add(
            f"lock_diagonal_{name}", diagonal,
            _with(
                w,
                "SELECT 'lock' AS kind, l::INTEGER AS b1, l::INTEGER AS b2 FROM dg WHERE l IS NOT NULL UNION ALL "
                "SELECT 'none', (coalesce(l, 32) - 1)::INTEGER, (coalesce(l, 32) - 1)::INTEGER FROM dg WHERE coalesce(l, 32) > 0",
                extra=diag,
            ),
        )
        add(
            f"lock_dimensional_{name}", dimensional,
            _with(w, "SELECT i AS b1, j AS b2 FROM fc UNION SELECT j AS b1, i AS b2 FROM fr", extra=firsts),
        )
        add(
            f"nosol_dimensional_{name}", lambda spark, sf, f=dimensional: f(spark, sf, keep="dead"),
            _with(
                w,
                "SELECT i AS b1, (coalesce(j, 32) - 1)::INTEGER AS b2 FROM idx LEFT JOIN fc USING (i) WHERE coalesce(j, 32) > 0 "
                "UNION SELECT (coalesce(j, 32) - 1)::INTEGER AS b1, i AS b2 FROM idx LEFT JOIN fr USING (i) WHERE coalesce(j, 32) > 0",
                extra=firsts,
            ),
        )
        # in two dimensions the lines decide every cell: what is left are the minimal locking cells
        add(
            f"live_cells_{name}", live,
            _with(
                w,
                "SELECT b1, b2, false AS undecided FROM ok AS a WHERE NOT EXISTS (SELECT 1 FROM ok AS b WHERE b.b1 <= a.b1 AND b.b2 <= a.b2 AND (b.b1 < a.b1 OR b.b2 < a.b2))",
                extra=", ok AS (SELECT grid.* FROM grid, bound WHERE n1 >= k)",
            ),
        )


# -- rewriting --------------------------------------------------------------------------


def _rewrite_queries() -> None:
    for w in WORKLOADS.values():
        for method in METHODS:
            add(f"rewrite_{method}_{w.name}", lambda spark, sf, w=w, m=method: solve(w, spark, sf, method=m).row(), W.winner_sql(w, BINS))
    w2 = WORKLOADS["w2"]
    add(
        "rewrite_distance_objective_w2", lambda spark, sf: solve(w2, spark, sf, objective="distance").row(),
        W.winner_sql(w2, BINS, objective="distance"),
    )
    for corner in ("inclusive", "open"):
        add(f"rewrite_{corner}_w2", lambda spark, sf, c=corner: solve(w2, spark, sf, corner=c).row(), W.winner_sql(w2, BINS, corner=corner))
    for order in ("l1", "linf", "value", "normalised"):
        add(f"rewrite_order_{order}_w2", lambda spark, sf, o=order: solve(w2, spark, sf, method="baseline", order=o).row(), W.winner_sql(w2, BINS))
    for use in (("diagonal",), ("dimensional",)):
        add(f"rewrite_prune_{use[0]}_f3", lambda spark, sf, u=use: solve(WORKLOADS["f3"], spark, sf, method="pruned", use=u).row(), W.winner_sql(WORKLOADS["f3"], BINS))
    add(
        "rewrite_prune_full_lines_w3", lambda spark, sf: solve(WORKLOADS["w3"], spark, sf, method="pruned", mode="full_lines").row(),
        W.winner_sql(WORKLOADS["w3"], BINS),
    )
    for label, options in (("cold", {"warm": False}), ("uncarried", {"carry": False})):
        add(f"rewrite_stepwise_{label}_f3", lambda spark, sf, o=options: solve(WORKLOADS["f3"], spark, sf, **o).row(), W.winner_sql(WORKLOADS["f3"], BINS))
    for name, most in (("w2", 128), ("w3", 64), ("w4", 32), ("f2", 128), ("f3", 64)):
        bins = 4
        while bins <= most:
            w = WORKLOADS[name]
            add(f"rewrite_bins_{bins}_{name}", lambda spark, sf, w=w, b=bins: solve(w, spark, sf, bins=b).row(), W.winner_sql(w, bins))
            bins *= 2
    for name in ("w2", "w3", "w4", "f2", "f3"):
        for percent in (25, 33, 50, 66):
            w = WORKLOADS[name]
            add(
                f"rewrite_increase_{percent}_{name}", lambda spark, sf, w=w, p=percent: solve(w, spark, sf, percent=p).row(),
                W.winner_sql(w, BINS, percent=percent),
            )

    # constraint sets: one, one more that it implies, one more that binds (counts relative to the query's own)
    def sets_of(spark, sf, share):
        query = w2.query(spark, sf)
        ks = [w2.constraint(query)]
        if share is not None:
            now = query.counts([CoverageConstraint("N", 0)])[1][0]
            ks.append(CoverageConstraint("N", raised(now, share)))
        return rewrite_for_coverage(query, ks, bins=BINS).row()

    own = "((SELECT n{} FROM origin) * {} + 99) // 100"
    for i, share in enumerate((None, 0, 45), 1):
        values = ["'R'"] if share is None else ["'R'", "'N'"]
        limits = [own.format(1, 125)] + ([] if share is None else [own.format(2, 100 + share)])
        add(f"rewrite_cc{i}_w2", lambda spark, sf, s=share: sets_of(spark, sf, s), W.winner_sql(w2, BINS, values=values, bounds=limits))

    def covered(spark, sf):
        query = w2.query(spark, sf)
        result = rewrite_for_coverage(query, [CoverageConstraint("R", 1)])
        return result.row().select("b1", "b2", "before", "total")

    add(
        "rewrite_already_covered_w2", covered,
        "SELECT 0::INTEGER AS b1, 0::INTEGER AS b2, count(*) AS before, count(*) AS total FROM lineitem WHERE l_quantity > 42 AND l_extendedprice > 85000",
    )

    def infeasible(spark, sf):
        query = w2.query(spark, sf)
        rows = []
        for k in (10**12,):
            rows.append((rewrite_for_coverage(query, [CoverageConstraint("R", k)]).status,))
        return _local(spark, rows, "status string")

    add("rewrite_none_w2", infeasible, "SELECT 'data_infeasible' AS status")


# -- samples ----------------------------------------------------------------------------

_SAMPLE_KEYS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
_SAMPLE_MONEY = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
_SAMPLE_MARKS = ["l_returnflag", "l_linestatus"]


def _keys():
    return (
        [F.col(c) for c in _SAMPLE_KEYS]
        + [F.col(c).cast("decimal(18,2)") for c in _SAMPLE_MONEY]
        + [F.col(c) for c in _SAMPLE_MARKS]
    )


_KEYS_SQL = ", ".join(
    [f"{c}::VARCHAR" for c in _SAMPLE_KEYS] + [f"{c}::DECIMAL(18,2)::VARCHAR" for c in _SAMPLE_MONEY] + _SAMPLE_MARKS
)


def _sampled_sql(k: int) -> str:
    return f"(SELECT * FROM lineitem ORDER BY md5(concat_ws('|', '0', {_KEYS_SQL})), {_KEYS_SQL} LIMIT {k})"


def _sample_queries() -> None:
    w2 = WORKLOADS["w2"]

    def sampled(spark, sf, k, seed=0):
        base = w2.base(spark, sf)
        return sampling.uniform_sample(base, k, seed, _keys())

    def of_sample(spark, sf, k):
        """The rewriting computed on the sample alone: bounds and bins are the table's."""
        query = w2.query(spark, sf)
        on = CoverageQuery(sampled(spark, sf, k), query.predicates, query.sensitive)
        now = on.counts([CoverageConstraint("R", 0)])[1][0]
        return rewrite_for_coverage(on, [CoverageConstraint("R", raised(now, 25))], bins=BINS).row()

    for k in (600, 2400, 9604, 16588):
        add(f"rewrite_sampled_{k}_w2", lambda spark, sf, k=k: of_sample(spark, sf, k), W.winner_sql(w2, BINS, base=_sampled_sql(k)))

    def verified(spark, sf):
        query = w2.query(spark, sf)
        ks = [w2.constraint(query)]
        result = rewrite_for_coverage(query, ks, sample=sampled(spark, sf, 9604), verify=True, repair=True)
        return _local(spark, [(result.verified, result.counts[0] >= ks[0].at_least)], "verified boolean, holds boolean")

    add("rewrite_sampled_repaired_w2", verified, "SELECT true AS verified, true AS holds")

    def error(spark, sf):
        query = w2.query(spark, sf)
        ax = axes(query, BINS)
        ks = [CoverageConstraint("R", 0)]
        exact = GridEstimator(query, ks, ax).grid
        n, k = query.base.count(), 9604
        sample = CoverageQuery(sampled(spark, sf, k), query.predicates, query.sensitive)
        part = CumulativeGrid.from_histogram(grid_histogram(sample, ks, ax), list(exact.shape), 1)
        scaled = CumulativeGrid(part.total * (n / min(k, n)), [])
        most, mean = measures.grid_error(scaled, exact, n)
        return _local(spark, [(round(most, 6), round(mean, 6))], "max_error double, mean_error double")

    add(
        "grid_error_w2", error,
        f"WITH e AS (WITH {W.grid_sql(w2, BINS)} SELECT b1, b2, total FROM grid), "
        f"p AS (WITH {W.grid_sql(w2, BINS, base=_sampled_sql(9604))} SELECT b1, b2, total AS part FROM grid), "
        "n AS (SELECT count(*)::DOUBLE AS n, least(count(*), 9604)::DOUBLE AS k FROM lineitem), "
        "g AS (SELECT abs(part * (n / k) - total) / n AS x FROM e JOIN p USING (b1, b2), n) "
        "SELECT round(max(x), 6) AS max_error, round(avg(x), 6) AS mean_error FROM g",
    )

    def sizes(spark, sf):
        """Rows for an error and a confidence, corrected for the rows that a candidate may take."""
        most = w2.base(spark, sf).where("l_quantity IS NOT NULL AND l_extendedprice IS NOT NULL").agg(F.count("l_quantity")).first()[0]
        rows = [
            (e, c, sampling.sample_size(e, c), sampling.sample_size(e, c, most) if most else None)
            for e, c in ((0.01, 0.95), (0.01, 0.99), (0.001, 0.99))
        ]
        return _local(spark, rows, "error double, confidence double, rows long, corrected long")

    z = "(SELECT unnest([0.01, 0.01, 0.001]) AS error, unnest([0.95, 0.99, 0.99]) AS confidence, unnest([1.959963984540054, 2.5758293035489, 2.5758293035489]) AS z)"
    add(
        "sample_sizes", sizes,
        "SELECT error::DOUBLE AS error, confidence::DOUBLE AS confidence, ceil(round(n, 6))::BIGINT AS rows, ceil(round(n / (1 + (n - 1) / most), 6))::BIGINT AS corrected "
        f"FROM (SELECT error, confidence, z * z / (4 * error * error) AS n FROM {z}), "
        "(SELECT count(*) AS most FROM lineitem WHERE l_quantity IS NOT NULL AND l_extendedprice IS NOT NULL)",
    )

    def reused(spark, sf):
        """Three rewritings of one shape of query from one kept sample, verified and repaired."""
        kept, rows = sampling.SampleCatalog(), []
        for percent in (10, 25, 50):
            query = w2.query(spark, sf)
            ks = [w2.constraint(query, percent)]
            found = rewrite_for_coverage(query, ks, samples=kept, sample_rows=4000, tables=("lineitem",), repair=True)
            rows.append((percent, found.counts[0] >= ks[0].at_least, found.before, kept.hits))
        kept.clear()
        return _local(spark, rows, "percent int, holds boolean, before long, hits int")

    add(
        "rewrite_sample_reuse_w2", reused,
        "SELECT p::INTEGER AS percent, true AS holds, (SELECT count(*) FROM lineitem WHERE l_quantity > 42 AND l_extendedprice > 85000) AS before, "
        "h::INTEGER AS hits FROM (SELECT unnest([10, 25, 50]) AS p, unnest([0, 1, 2]) AS h)",
    )

    def believed(spark, sf):
        """A sample of returned rows alone takes the query as covered; the table's counts do not."""
        query = w2.query(spark, sf)
        k = w2.constraint(query)
        biased = query.base.where("l_returnflag = 'R'")
        doubted = rewrite_for_coverage(query, [k], sample=biased, population=10 * biased.count())
        mended = rewrite_for_coverage(query, [k], sample=biased, population=10 * biased.count(), repair=True)
        rows = [(f.status, f.verified, f.before, f.counts[0] >= k.at_least) for f in (doubted, mended)]
        return _local(spark, rows, "status string, verified boolean, before long, holds boolean")

    add(
        "rewrite_sampled_covered_w2", believed,
        "SELECT status, holds AS verified, (SELECT count(*) FROM lineitem WHERE l_quantity > 42 AND l_extendedprice > 85000) AS before, holds "
        "FROM (SELECT unnest(['sample_covered', 'rewritten']) AS status, unnest([false, true]) AS holds)",
    )

    def ruled(spark, sf):
        """Constraints that the system holds for a table's attribute, the stricter one of two."""
        query = w2.query(spark, sf)
        now = query.counts([CoverageConstraint("R", 0), CoverageConstraint("N", 0)])[1]
        rules = ConstraintRegistry()
        rules.register("lineitem", "l_returnflag", CoverageConstraint("R", raised(now[0], 25)))
        rules.register("lineitem", "l_returnflag", CoverageConstraint("N", raised(now[1], 45)))
        rules.register("orders", "l_returnflag", CoverageConstraint("A", 10**12))
        return rewrite_for_coverage(query, [CoverageConstraint("R", 1)], rules=rules, tables=("lineitem",), bins=BINS).row()

    limits = [f"((SELECT n{i} FROM origin) * {p} + 99) // 100" for i, p in ((1, 125), (2, 145))]
    add("rewrite_rules_w2", ruled, W.winner_sql(w2, BINS, values=["'R'", "'N'"], bounds=limits))

    text = (
        "SELECT l_quantity, l_extendedprice, l_returnflag FROM {v} WHERE l_quantity > :q AND l_extendedprice > :p AND (l_linestatus = 'O' OR l_tax > 0.02)"
    )
    kept_rows = "(SELECT * FROM lineitem WHERE l_linestatus = 'O' OR l_tax > 0.02)"

    def of_text(spark, sf):
        w2.base(spark, sf).createOrReplaceTempView("lineitem_rows")
        query = from_sql(
            spark, text.format(v="lineitem_rows"), {"q": 42.0, "p": 85000.0}, "l_returnflag", [("l_quantity", ">", "q"), ("l_extendedprice", ">", "p")]
        )
        return rewrite_for_coverage(query, increase={"R": 25}, bins=BINS).row()

    on_rows = replace(w2, base_sql=kept_rows, axes=tuple(replace(a, source=kept_rows) for a in w2.axes))
    add("from_sql_w2", of_text, W.winner_sql(on_rows, BINS))

    def of_frame(spark, sf):
        rows = w2.base(spark, sf).where("(l_linestatus = 'O' OR l_tax > 0.02) AND l_quantity > 42 AND l_extendedprice > 85000")
        return rewrite_for_coverage(from_dataframe(rows, "l_returnflag"), increase={"R": 25}, bins=BINS).row()

    add("from_dataframe_w2", of_frame, W.winner_sql(on_rows, BINS))

    bodies = (
        ("or", "SELECT * FROM lineitem_rows WHERE l_quantity > :q OR l_tax > 0.05"),
        ("not", "SELECT * FROM lineitem_rows WHERE NOT (l_quantity > :q)"),
        ("case", "SELECT * FROM lineitem_rows WHERE CASE WHEN l_quantity > :q THEN false ELSE true END"),
        ("limit", "SELECT * FROM (SELECT * FROM lineitem_rows WHERE l_quantity > :q LIMIT 10)"),
        ("aggregate", "SELECT l_returnflag, count(*) AS n FROM lineitem_rows WHERE l_quantity > :q GROUP BY l_returnflag"),
        ("subquery", "SELECT * FROM lineitem_rows WHERE l_orderkey IN (SELECT l_orderkey FROM lineitem_rows WHERE l_quantity > :q)"),
    )

    def refused(spark, sf):
        """Texts whose comparison is no conjunct, or lies under what is not monotone: refused,
        so they run as they are written; with the number of rows that they return."""
        w2.base(spark, sf).createOrReplaceTempView("lineitem_rows")
        parts = None
        for case, body in bodies:
            try:
                from_sql(spark, body, {"q": 42.0}, "l_returnflag", [("l_quantity", ">", "q")])
                no = False
            except ValueError:
                no = True
            found = spark.sql(body, args={"q": 42.0}).agg(F.count(F.lit(1)).alias("rows"))
            part = found.select(F.lit(case).alias("case"), F.lit(no).alias("refused"), "rows")
            parts = part if parts is None else parts.unionByName(part)
        return parts

    plain = lambda body: body.replace("lineitem_rows", "lineitem").replace(":q", "42.0::DOUBLE")
    add("from_sql_refused", refused, " UNION ALL ".join(f"SELECT '{c}' AS case, true AS refused, count(*) AS rows FROM ({plain(b)})" for c, b in bodies))
    add(
        "stratified_sample_w2",
        lambda spark, sf: sampling.stratified_sample(w2.base(spark, sf), "l_returnflag", {"R": 0.5, "A": 0.1, "N": 0.1}).groupBy("l_returnflag").count(),
    )
    add("bernoulli_sample_w2", lambda spark, sf: sampling.bernoulli_sample(w2.base(spark, sf), 0.1).agg(F.count(F.lit(1)).alias("n")))


# -- measures and results ---------------------------------------------------------------


def _measure_queries() -> None:
    for name in ("w2", "w3", "f2", "j2", "e2", "d2", *W.TYPED):
        w = WORKLOADS[name]
        where = " AND ".join(
            f"({a.sql})::DOUBLE {a.op} ({a.value!r}::DOUBLE {'+' if a.op[0] == '<' else '-'} s{j + 1} * b{j + 1}::DOUBLE)" for j, a in enumerate(w.axes)
        )
        first = " AND ".join(f"({a.sql})::DOUBLE {a.op} {a.value!r}::DOUBLE" for a in w.axes)
        best = f"win AS ({W.winner_sql(w, BINS)}), bounds AS ({W.bounds_sql(w)}), steps AS ({W.steps_sql(w, BINS)})"

        def rewritten(spark, sf, w=w):
            return solve(w, spark, sf).dataframe().groupBy(F.col(w.sensitive).alias("s")).agg(F.count(F.lit(1)).alias("n"))

        add(
            f"rewritten_rows_{name}", rewritten,
            f"WITH {best} SELECT {w.sensitive} AS s, count(*) AS n FROM {w.base_sql}, steps, win WHERE {where} GROUP BY 1",
        )

        if name in W.TYPED:
            continue

        def gained(spark, sf, w=w):
            result = solve(w, spark, sf)
            old = result.query.original().groupBy(F.col(w.sensitive).alias("s")).agg(F.count(F.lit(1)).alias("before"))
            new = result.dataframe().groupBy(F.col(w.sensitive).alias("s")).agg(F.count(F.lit(1)).alias("after"))
            both = new.join(old, "s", "left").fillna(0, ["before"])
            return both.select("s", "before", "after", (F.col("after") - F.col("before")).alias("gained"))

        add(
            f"gained_rows_{name}", gained,
            f"WITH {best}, old AS (SELECT {w.sensitive} AS s, count(*) AS before FROM {w.base_sql} WHERE {first} GROUP BY 1), "
            f"new AS (SELECT {w.sensitive} AS s, count(*) AS after FROM {w.base_sql}, steps, win WHERE {where} GROUP BY 1) "
            "SELECT s, coalesce(before, 0) AS before, after, after - coalesce(before, 0) AS gained FROM new LEFT JOIN old USING (s)",
        )

        def contained(spark, sf, w=w):
            """Rows of the query, and how many of them the rewritten query holds."""
            result = solve(w, spark, sf)
            inside = F.expr(result.condition)
            return result.query.original().agg(F.count(F.lit(1)).alias("rows"), F.count_if(inside).alias("inside"))

        add(f"containment_{name}", contained, f"SELECT count(*) AS rows, count(*) AS inside FROM {w.base_sql} WHERE {first}")

        def degree(spark, sf, w=w):
            row = solve(w, spark, sf).row()
            return row.select("before", "total", relaxation(F.col("total"), F.col("before")).alias("relaxation"))

        add(f"relaxation_degree_{name}", degree, f"WITH {best} SELECT before, total, relaxation FROM win")

        def report(spark, sf, w=w):
            result = solve(w, spark, sf)
            return measures.coverage_report(result.query, result.constraints, result.dataframe())

        v = f"'{w.value}'"
        add(
            f"coverage_report_{name}", report,
            f"WITH {best}, o AS (SELECT count(*) FILTER ({w.sensitive} = {w.value_sql}) AS q FROM {w.base_sql} WHERE {first}), "
            f"k AS (SELECT (q * {100 + w.percent} + 99) // 100 AS k, q FROM o) "
            f"SELECT {v} AS value, k AS at_least, q AS before, n1 AS after, q - k AS slack_before, n1 - k AS slack_after FROM k, win",
        )

        def share(spark, sf, w=w):
            """Share of the constrained value in the table and in the query's result."""
            query = w.query(spark, sf)
            inside = F.lit(True)
            for p in query.predicates:
                inside = inside & p.test(p.axis(query.base), p.value)
            hit = F.col(w.sensitive) == F.lit(w.value)
            ratio = lambda a, b: F.round(F.try_divide(a.cast("double"), b.cast("double")), 6)
            everything, result = F.count(F.lit(1)), F.count_if(inside)
            return query.base.agg(
                ratio(F.count_if(hit), everything).alias("share_in_table"),
                ratio(F.count_if(hit & inside), result).alias("share_in_result"),
                ratio(result, everything).alias("selectivity"),
            )

        add(
            f"sensitive_share_{name}", share,
            f"SELECT round(count(*) FILTER ({w.sensitive} = {w.value_sql})::DOUBLE / count(*), 6) AS share_in_table, "
            f"round(count(*) FILTER ({w.sensitive} = {w.value_sql} AND {first})::DOUBLE / nullif(count(*) FILTER ({first}), 0), 6) AS share_in_result, "
            f"round(count(*) FILTER ({first})::DOUBLE / count(*), 6) AS selectivity FROM {w.base_sql}",
        )

        def stats(spark, sf, w=w):
            rows = []
            for m in METHODS:
                s = solve(w, spark, sf, method=m).stats
                rows.append((m, s.prune_cells, s.search_cells, s.visited, s.estimations, round(s.pruned_fraction, 6), s.prune_seconds, s.search_seconds))
            return _local(
                spark, rows,
                "method string, prune_cells int, search_cells int, visited int, estimations int, pruned_fraction double, prune_seconds double, search_seconds double",
            )

        add(f"search_stats_{name}", stats)

    w2 = WORKLOADS["w2"]

    def monotone(spark, sf):
        cells = _cells(w2, spark, sf)
        falls = []
        for n, o in (("b1", "b2"), ("b2", "b1")):
            before = Window.partitionBy(o).orderBy(n)
            falls.append(
                cells.select(
                    F.lit(n).alias("axis"),
                    (F.col("total") < F.lag("total").over(before)).alias("t"),
                    (F.col("n1") < F.lag("n1").over(before)).alias("s"),
                )
            )
        return falls[0].union(falls[1]).groupBy("axis").agg(F.count_if(F.col("t") | F.col("s")).alias("falls"), F.count(F.lit(1)).alias("cells"))

    add("monotone_check_w2", monotone, f"SELECT unnest(['b1', 'b2']) AS axis, 0::BIGINT AS falls, {BINS * BINS}::BIGINT AS cells")

    def distance(spark, sf):
        result = solve(w2, spark, sf)
        start = [a.predicate.value for a in result.axes]
        steps, spans = [a.step for a in result.axes], [a.step * a.bins for a in result.axes]
        rows = [
            (k, round(measures.rewrite_distance(start, result.constants, k, s), 6))
            for k, s in (("raw", None), ("index", steps), ("normalised", spans))
        ]
        return _local(spark, rows, "kind string, distance double")

    add(
        "rewrite_distances_w2", distance,
        f"WITH win AS ({W.winner_sql(w2, BINS)}), bounds AS ({W.bounds_sql(w2)}), steps AS ({W.steps_sql(w2, BINS)}) "
        "SELECT 'raw' AS kind, round(sqrt(power(s1 * b1, 2) + power(s2 * b2, 2)), 6) AS distance FROM steps, win UNION ALL "
        "SELECT 'index', round(sqrt(b1 * b1 + b2 * b2), 6) FROM win UNION ALL "
        "SELECT 'normalised', round(sqrt(power(b1 / 32.0::DOUBLE, 2) + power(b2 / 32.0::DOUBLE, 2)), 6) FROM win",
    )

    def agreement(spark, sf):
        rows = [(n, measures.methods_agree([solve(w, spark, sf, method=m) for m in METHODS])) for n, w in WORKLOADS.items() if n in ("w2", "w3", "f2", "f3")]
        return _local(spark, rows, "workload string, agree boolean")

    add("methods_agree", agreement, "SELECT unnest(['w2', 'w3', 'f2', 'f3']) AS workload, true AS agree")
    moved = " UNION ALL ".join(
        f"SELECT 'predicate' AS kind, '{a.expr} {a.op}' AS item, {a.value!r}::DOUBLE AS before, {a.value!r}::DOUBLE - s{j + 1} * b{j + 1}::DOUBLE AS after FROM steps, win"
        for j, a in enumerate(w2.axes)
    )
    add(
        "explain_rewrite_w2", lambda spark, sf: explain_rewrite(solve(w2, spark, sf)),
        f"WITH win AS ({W.winner_sql(w2, BINS)}), bounds AS ({W.bounds_sql(w2)}), steps AS ({W.steps_sql(w2, BINS)}) {moved} UNION ALL "
        "SELECT 'constraint', 'R', (SELECT count(*) FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 42 AND l_extendedprice > 85000)::DOUBLE, n1::DOUBLE FROM win",
    )

    def catalyst(spark, sf):
        query = w2.query(spark, sf)
        ks = [w2.constraint(query)]
        rough, exact = CatalystStatsEstimator(query, ks, axes(query, 8)), GridEstimator(query, ks, axes(query, 8))
        return _local(spark, [(i, rough((i, i))[0], exact((i, i))[0]) for i in range(8)], "i int, estimated long, exact long")

    add("catalyst_estimate_w2", catalyst)

    def per_cell(spark, sf):
        """A job per visited cell, the literal cost: same answer as the grid's."""
        result = solve(w2, spark, sf, bins=8, method="baseline", estimator="scan", verify=False)
        return result.row()

    add("rewrite_scan_estimator_w2", per_cell, W.winner_sql(w2, 8))

    def batched(spark, sf):
        return solve(w2, spark, sf, bins=8, method="pruned", estimator="batch", verify=False).row()

    add("rewrite_batch_estimator_w2", batched, W.winner_sql(w2, 8))

    def ranked(spark, sf):
        """The exhaustive search as one DataFrame plan: top-k of the feasible cells."""
        far = index_distance([F.col("b1"), F.col("b2")])
        return _feasible(w2, spark, sf).orderBy("total", far, "b1", "b2").limit(1)

    add("exhaustive_plan_w2", ranked, _with(w2, "SELECT grid.* FROM grid, bound WHERE n1 >= k ORDER BY total, b1 * b1 + b2 * b2, b1, b2 LIMIT 1"))

    def rows_of(spark, sf):
        query = w2.query(spark, sf)
        return entry_rows(query, axes(query, BINS)).groupBy("s").agg(F.count(F.lit(1)).alias("n"))

    add("reachable_rows_w2", rows_of, f"WITH {W.entries_sql(w2, BINS)} SELECT s, count(*) AS n FROM entry GROUP BY s")


def _fill() -> None:
    if _FOUND:
        return
    _grid_queries()
    _region_queries()
    _rewrite_queries()
    _sample_queries()
    _measure_queries()
    for name, (fn, sql) in experiments.ANSWERS.items():
        add(name, fn, sql)
    add("experiment_costs", experiments.costs)
    for name in ("experiment_samples", "experiment_estimation"):
        add(name, experiments.EXPERIMENTS[name])
    add("experiment_sizes", lambda spark, sf: experiments.sizes(spark, [sf]))
    for module in (filters, joins, aggregates, windows, sorts, sets, scalars, udfs, streams):
        for name, (fn, sql) in module.QUERIES.items():
            add(name, fn, sql)


def queries() -> dict[str, Query]:
    _fill()
    return {n: fn for n, (fn, _) in _FOUND.items()}


def oracle_sql() -> dict[str, str]:
    _fill()
    return {n: sql for n, (_, sql) in _FOUND.items() if sql}


__all__ = ["index_names", "oracle_sql", "queries"]
