"""The experiment workloads on the given tables, each in Spark and as oracle SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.model import CoverageConstraint, CoverageQuery, RelaxablePredicate, constraint_from_increase, ordinal
from .sources.tables import table


@dataclass(frozen=True)
class Axis:
    """A relaxable predicate: Spark expression, operator, constant, the table whose extreme
    limits it, and the same expression for DuckDB where the dialects differ."""

    expr: str
    op: str
    value: float
    source: str
    duck: str = ""
    source_expr: str = ""

    @property
    def sql(self) -> str:
        return self.duck or self.expr


@dataclass(frozen=True)
class Workload:
    name: str
    base: Callable[[SparkSession, str], DataFrame]
    base_sql: str
    axes: tuple[Axis, ...]
    sensitive: str
    value: object
    percent: int = 25

    @property
    def value_sql(self) -> str:
        return f"'{self.value}'" if isinstance(self.value, str) else str(self.value)

    def query(self, spark: SparkSession, sf_dir: str) -> CoverageQuery:
        frames: dict[str, DataFrame] = {}
        predicates = []
        for a in self.axes:
            source = frames.setdefault(a.source, table(spark, sf_dir, a.source))
            predicates.append(RelaxablePredicate(a.expr, a.op, a.value, source))
        return CoverageQuery(self.base(spark, sf_dir), predicates, self.sensitive)

    def constraint(self, query: CoverageQuery, percent: int | None = None) -> CoverageConstraint:
        return constraint_from_increase(query, self.value, self.percent if percent is None else percent)


def _one(name: str, *columns: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf: table(spark, sf, name).select(*columns) if columns else table(spark, sf, name)


def _labelled(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").join(table(spark, sf, "labels"), "doc_id")


def _star(spark: SparkSession, sf: str) -> DataFrame:
    """Foreign-key chain; the optimizer broadcasts the dimensions that are small enough."""
    t = lambda n: table(spark, sf, n)
    return (
        t("lineitem")
        .join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    )


_LI = lambda e, op, v: Axis(e, op, v, "lineitem")
_WORD_LENGTH = "CAST(n_chars AS DOUBLE) / size(split(text, ' '))"
_WORD_LENGTH_DUCK = "CAST(n_chars AS DOUBLE) / len(string_split(text, ' '))"
_QUANTITY, _PRICE = _LI("l_quantity", ">", 42.0), _LI("l_extendedprice", ">", 85000.0)
_DISCOUNT, _TAX = _LI("l_discount", ">", 0.01), _LI("l_tax", ">=", 0.02)
_LONG = Axis("n_chars", ">", 6000.0, "documents")
_WORDS_BELOW = Axis(_WORD_LENGTH, "<", 7.0, "documents", _WORD_LENGTH_DUCK)
_WORDS_ABOVE = Axis(_WORD_LENGTH, ">", 5.0, "documents", _WORD_LENGTH_DUCK)
_DOCS_SQL = "documents JOIN labels USING (doc_id)"
_STAR_SQL = (
    "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey "
    "JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
)
_URGENCY = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
_HOUR = 3_600_000_000
#: 1996-01-01 in microseconds.
_NEW_YEAR = 820_454_400_000_000.0

WORKLOADS = {
    w.name: w
    for w in (
        Workload("w2", _one("lineitem"), "lineitem", (_QUANTITY, _PRICE), "l_returnflag", "R"),
        Workload("w3", _one("lineitem"), "lineitem", (_QUANTITY, _PRICE, _DISCOUNT), "l_returnflag", "R"),
        Workload("w4", _one("lineitem"), "lineitem", (_QUANTITY, _PRICE, _DISCOUNT, _TAX), "l_returnflag", "R"),
        Workload(
            "w4x", _one("lineitem"), "lineitem",
            (_LI("l_quantity", ">", 5.0), _LI("l_tax", ">=", 0.03), _LI("l_discount", ">", 0.02), _LI("l_extendedprice", ">", 100000.0)),
            "l_returnflag", "R",
        ),
        Workload("w9", _one("lineitem"), "lineitem", (_LI("l_quantity", ">", 30.0), _LI("l_extendedprice", ">", 50000.0)), "l_returnflag", "R"),
        Workload("f2", _labelled, _DOCS_SQL, (_LONG, _WORDS_BELOW), "toxic", 1),
        Workload("f3", _labelled, _DOCS_SQL, (_LONG, _WORDS_BELOW, _WORDS_ABOVE), "toxic", 1),
        Workload("j2", _star, _STAR_SQL, (_LI("l_quantity", "<", 10.0), Axis("o_totalprice", "<", 100000.0, "orders")), "r_name", "ASIA"),
        Workload("e2", _one("events"), "events", (Axis("value", ">", 150.0, "events"), Axis("user_id", "<", 100.0, "events")), "event_type", "purchase"),
        Workload("d2", _one("documents"), "documents", (Axis("n_chars", "<", 400.0, "documents"), Axis("doc_id", "<", 700.0, "documents")), "lang", "es"),
        Workload(
            "x13", _one("orders"), "orders",
            (Axis("o_orderdate", "<", _NEW_YEAR, "orders", "epoch_us(o_orderdate)"), Axis("o_totalprice", "<", 100000.0, "orders")),
            "o_orderpriority", "1-URGENT",
        ),
        # axes of other types: instants, intervals, decimals, ranked categories, JSON fields, array elements
        Workload(
            "zoned", _one("lineitem"), "lineitem",
            (Axis("timestamp_seconds(l_orderkey * 3600)", "<", 500.0 * _HOUR, "lineitem", f"(l_orderkey * {_HOUR})"), _PRICE), "l_returnflag", "R",
        ),
        Workload(
            "interval", _one("lineitem"), "lineitem",
            (
                Axis(
                    "make_dt_interval(l_linenumber, CAST(l_quantity AS INT))", "<", 60.0 * _HOUR, "lineitem",
                    f"((l_linenumber * 24 + CAST(l_quantity AS BIGINT)) * {_HOUR})",
                ),
                _PRICE,
            ),
            "l_returnflag", "R",
        ),
        Workload(
            "decimal", _one("lineitem"), "lineitem",
            (_LI("CAST(l_extendedprice AS DECIMAL(12,2))", ">=", 85000.0), _LI("CAST(l_quantity AS DECIMAL(9,1))", ">", 42.0)), "l_returnflag", "R",
        ),
        Workload(
            "ordinal", _one("orders"), "orders",
            (
                Axis(ordinal("o_orderpriority", _URGENCY), "<=", 2.0, "orders", f"nullif(list_position({_URGENCY}, o_orderpriority), 0)"),
                Axis("o_totalprice", "<", 100000.0, "orders"),
            ),
            "o_orderstatus", "F",
        ),
        Workload(
            "json", _one("events"), "events",
            (
                Axis("CAST(get_json_object(props, '$.k') AS INT)", "<", 20.0, "events", "CAST(regexp_extract(props, '[0-9]+') AS INTEGER)"),
                Axis("value", ">", 100.0, "events"),
            ),
            "event_type", "purchase",
        ),
        Workload(
            "array", _one("embeddings"), "embeddings",
            (Axis("get(embedding, 0)", ">", 0.125, "embeddings", "embedding[1]"), Axis("get(embedding, 1)", "<", 0.0625, "embeddings", "embedding[2]")),
            "label", 1,
        ),
    )
}
#: Those whose axes are of types other than numbers.
TYPED = ("zoned", "interval", "decimal", "ordinal", "json", "array")


# -- oracle SQL -------------------------------------------------------------------------


def bounds_sql(w: Workload) -> str:
    """One row of extremes e1..ed, from the axes' own tables."""
    parts = [
        f"(SELECT {'max' if a.op[0] == '<' else 'min'}({a.sql})::DOUBLE FROM {a.source}) AS e{j + 1}" for j, a in enumerate(w.axes)
    ]
    return "SELECT " + ", ".join(parts)


def steps_sql(w: Workload, bins: int) -> str:
    parts = []
    for j, a in enumerate(w.axes):
        v = f"{a.value!r}::DOUBLE"
        room = f"e{j + 1} - {v}" if a.op[0] == "<" else f"{v} - e{j + 1}"
        parts.append(f"greatest({room}, 0::DOUBLE) / {bins}::DOUBLE AS s{j + 1}")
    return f"SELECT {', '.join(parts)} FROM bounds"


def _rejects(a: Axis, j: int, bins: int, corner: str) -> str:
    points = bins + (corner != "literal")
    sign = "+" if a.op[0] == "<" else "-"
    test = f"x{j} {a.op} ({a.value!r}::DOUBLE {sign} s{j} * i::DOUBLE)"
    if corner == "open":
        test = f"(i = {points - 1} OR {test})"
    return f"len(list_filter(range({points}), lambda i: NOT ({test})))"


def entries_sql(w: Workload, bins: int, corner: str = "literal", base: str | None = None) -> str:
    """CTEs bounds, steps, entry(s, b1..bd): entry indexes by counting the thresholds that
    reject a row."""
    points = bins + (corner != "literal")
    d = len(w.axes)
    xs = ", ".join(f"({a.sql})::DOUBLE AS x{j + 1}" for j, a in enumerate(w.axes))
    alive = " AND ".join(f"x{j + 1} IS NOT NULL" for j in range(d))
    bs = ", ".join(f"{_rejects(a, j + 1, bins, corner)}::INTEGER AS b{j + 1}" for j, a in enumerate(w.axes))
    inside = " AND ".join(f"b{j + 1} < {points}" for j in range(d))
    return (
        f"bounds AS ({bounds_sql(w)}), steps AS ({steps_sql(w, bins)}), "
        f"value AS (SELECT {w.sensitive} AS s, {xs} FROM {base or w.base_sql}), "
        f"entry AS (SELECT * FROM (SELECT s, {bs} FROM value, steps WHERE {alive}) WHERE {inside})"
    )


def names(d: int) -> str:
    return ", ".join(f"b{j + 1}" for j in range(d))


def grid_sql(w: Workload, bins: int, corner: str = "literal", values: list | None = None, base: str | None = None) -> str:
    """CTEs up to grid(b1..bd, total, n1..nt): every candidate's counts by running sums."""
    points, d = bins + (corner != "literal"), len(w.axes)
    values = [w.value_sql] if values is None else values
    counts = ["total", *(f"n{i + 1}" for i in range(len(values)))]
    filters = ", ".join(f"count(*) FILTER (s = {v}) AS n{i + 1}" for i, v in enumerate(values))
    out = entries_sql(w, bins, corner, base) + f", hist AS (SELECT {names(d)}, count(*) AS total, {filters} FROM entry GROUP BY {names(d)}), "
    ranges = ", ".join(f"(SELECT unnest(range({points}))::INTEGER AS b{j + 1})" for j in range(d))
    zero = ", ".join(f"coalesce({c}, 0) AS {c}" for c in counts)
    out += f"g0 AS (SELECT {names(d)}, {zero} FROM (SELECT * FROM {ranges}) LEFT JOIN hist USING ({names(d)}))"
    for j in range(d):
        others = [f"b{k + 1}" for k in range(d) if k != j]
        part = f"PARTITION BY {', '.join(others)} " if others else ""
        sums = ", ".join(f"sum({c}) OVER ({part}ORDER BY b{j + 1} ROWS UNBOUNDED PRECEDING)::BIGINT AS {c}" for c in counts)
        out += f", g{j + 1} AS (SELECT {names(d)}, {sums} FROM g{j})"
    return out + f", grid AS (SELECT * FROM g{d})"


def origin_sql(d: int) -> str:
    return "SELECT * FROM grid WHERE " + " AND ".join(f"b{j + 1} = 0" for j in range(d))


def winner_sql(
    w: Workload, bins: int, percent: int | None = None, corner: str = "literal", objective: str = "cardinality",
    values: list | None = None, bounds: list[str] | None = None, base: str | None = None,
) -> str:
    """The rewriting's row by full enumeration of the candidates."""
    d, percent = len(w.axes), w.percent if percent is None else percent
    values = [w.value_sql] if values is None else values
    bounds = bounds or [f"((SELECT n1 FROM origin) * {100 + percent} + 99) // 100"]
    ok = " AND ".join(f"n{i + 1} >= {b}" for i, b in enumerate(bounds))
    far = " + ".join(f"b{j + 1} * b{j + 1}" for j in range(d))
    by = f"total, {far}, {names(d)}" if objective == "cardinality" else f"{far}, total, {names(d)}"
    counts = ", ".join(f"n{i + 1}::BIGINT AS n{i + 1}" for i in range(len(values)))
    return (
        f"WITH {grid_sql(w, bins, corner, values, base)}, origin AS ({origin_sql(d)}) "
        f"SELECT {names(d)}, (SELECT total FROM origin)::BIGINT AS before, total::BIGINT AS total, {counts}, "
        f"round((total - (SELECT total FROM origin))::DOUBLE / nullif((SELECT total FROM origin), 0), 6) AS relaxation "
        f"FROM grid WHERE {ok} ORDER BY {by} LIMIT 1"
    )
