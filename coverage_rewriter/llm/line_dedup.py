"""Line dedup by a suffix array over line-ID sequences (DataFrame operations only).

A document is its sequence of lines; line IDs are 128-bit hashes. Lines that occur once
in the corpus can be in no repeated run: they end every run and drop out at once. Over the
other positions prefix doubling sorts the suffixes: the rank of 2^k lines at a position is
that of the pair (rank at the position, rank 2^k further on). Ranks are dense and ordered
over the whole corpus; each round deals the distinct pairs by range, numbers them within
partitions and adds the partitions' offsets, so no single task sees them all and a line
that a third of all rows share costs one row per partition. Suffixes never leave their
document. A position whose run of 2^k lines is unique leaves; doubling ends when none is left.

The longest common prefix of a suffix with any other is put together from the levels, the
greatest power first: a run grows by 2^k lines where the grown run still occurs twice. The
suffixes that share it are its longest-common-prefix interval, and the runs that no longer
one starting a line earlier contains are the maximal repeated runs.

What goes: a line that a later copy of a repeated run of ``min_lines`` or more covers, in
corpus order (doc_id, then place), unless the first copy of a run of ``min_lines`` covers it
too. So each repeated run of ``min_lines`` stays whole where it comes first, and of a longer
one all parts. Who comes first among runs of ``min_lines`` is read off the ranks at that
depth: the interval there is the union of all deeper ones.

Where ``min_words`` is given, a repeated line of so many words is a run by itself, but a
text that is that one line is left alone while the line's first occurrence is a whole text
too: then it is a copy of a document, which is for document dedup to find.

Null texts have no lines and come back null; an empty text is one empty line. Rows that
repeat both doc_id and text are one document listed twice: both come back alike. Rows that
share a doc_id with different texts count as documents of their own, ordered by text
hash. A null doc_id sorts first. Extra columns stay as they are. Names that begin with
two underscores are the operator's own.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, written

MIN_LINES = 2


def _lines(text: Column) -> Column:
    return F.split(text, "\n")


def _text_mark(text: Column) -> Column:
    return F.xxhash64(text)


def line_ids(docs: DataFrame, text: str = "text", id: str = "doc_id") -> DataFrame:
    """(doc, mark, at, a, b): the lines of each distinct document with 128-bit ids."""
    hashed = F.transform(
        _lines(F.col("text")), lambda x: F.struct(F.xxhash64(x).alias("a"), F.xxhash64(F.lit(1), x).alias("b"))
    )
    rows = docs.select(F.col(id).cast("long").alias("doc"), F.col(text).alias("text")).where(F.col("text").isNotNull())
    flat = rows.select("doc", _text_mark(F.col("text")).alias("mark"), F.posexplode(hashed).alias("at", "line"))
    flat = flat.select("doc", "mark", "at", "line.a", "line.b")
    return flat.groupBy("doc", "mark", "at").agg(F.first("a").alias("a"), F.first("b").alias("b"))


def _dense_ranks(keys: DataFrame, names: list[str]) -> DataFrame:
    """Distinct keys -> keys with ``rank``: 1, 2, ... in the keys' order, corpus-wide."""
    spark = keys.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = keys.repartitionByRange(n, *names).withColumn("part", F.spark_partition_id())
    local = dealt.withColumn("place", F.row_number().over(Window.partitionBy("part").orderBy(*names)))
    held = written(local, "ranks")
    # one row per partition
    counts = held.groupBy("part").agg(F.max("place").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    return held.join(F.broadcast(offsets), "part").select(*names, (F.col("offset") + F.col("place")).alias("rank"))


def _order() -> Column:
    """Place in the corpus, comparable."""
    return F.struct(F.col("doc").isNotNull().alias("known"), "doc", "mark", "at")


def _longer(now: DataFrame, step: int) -> DataFrame:
    """Ranks (doc, mark, at, rank) of runs that are ``step`` lines longer, where those occur
    twice; ``step`` is at most the length of the given ones, which then overlap."""
    place = Window.partitionBy("doc", "mark").orderBy("at")
    ahead = F.max("rank").over(place.rangeBetween(step, step))  # the one row at + step, if it is there
    pairs = written(now.withColumn("next", ahead).where(F.col("next").isNotNull()), "pairs")
    again = pairs.groupBy("rank", "next").agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    ranks = _dense_ranks(again.withColumnsRenamed({"rank": "r1", "next": "r2"}), ["r1", "r2"])
    after = pairs.join(ranks.withColumnRenamed("rank", "new"), (F.col("rank") == F.col("r1")) & (F.col("next") == F.col("r2")))
    after = written(after.select("doc", "mark", "at", F.col("new").alias("rank")), "suffixes")
    discard(pairs)
    return after


def suffix_levels(lines: DataFrame, depth: int | None = None) -> list[DataFrame]:
    """Level k: (doc, mark, at, rank), the order of the suffixes by their first 2^k lines.

    Equal ranks mean equal first 2^k lines. Only positions whose run occurs at least twice
    in the corpus are kept, so a position that is missing ends every run. Levels end where
    no run occurs twice, or with the last that is no deeper than ``depth``."""
    repeated = lines.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    ranks = _dense_ranks(repeated, ["a", "b"])
    levels = [written(lines.join(ranks, ["a", "b"]).select("doc", "mark", "at", "rank"), "suffixes")]
    while depth is None or 2 << (len(levels) - 1) <= depth:
        after = _longer(levels[-1], 1 << (len(levels) - 1))
        if after.isEmpty():
            break
        levels.append(after)
    return levels


def suffix_ranks(levels: list[DataFrame], depth: int) -> DataFrame:
    """(doc, mark, at, rank): order of the suffixes by their first ``depth`` lines."""
    k = depth.bit_length() - 1
    if k >= len(levels):
        return levels[-1].where(F.lit(False))
    rest = depth - (1 << k)
    return _longer(levels[k], rest) if rest else levels[k]


_HERE = ["doc", "mark", "at"]


def _at(rows: DataFrame, ranks: DataFrame, ahead: Column, how: str) -> DataFrame:
    """``rows`` with the ``rank`` that stands ``ahead`` lines on in their documents."""
    there = ranks.select(F.col("doc").alias("d"), F.col("mark").alias("m"), F.col("at").alias("a"), *[c for c in ranks.columns if c == "rank"])
    same = F.col("doc").eqNullSafe(F.col("d")) & (F.col("mark") == F.col("m")) & (F.col("at") + ahead == F.col("a"))
    joined = rows.join(there, same, how)
    return joined if how == "left_anti" else joined.drop("d", "m", "a")


def longest_runs(levels: list[DataFrame]) -> DataFrame:
    """(doc, mark, at, length): per position the longest run from it that occurs twice, its
    longest common prefix with any other suffix.

    From the top level down, all that share a run so far (``cls``) try to grow it by 2^k
    lines together and split by what follows. Where a part grows and others are left, one
    member of each grown part stays with those, for it too may share a little more with
    them; so a round handles less than twice the positions, however large the intervals."""
    order = _order()
    state = None
    for k in range(len(levels) - 1, -1, -1):
        step, ranks = 1 << k, levels[k]
        parts = []
        if state is not None:
            looked = written(_at(state, ranks, F.col("length"), "left"), "looked")
            discard(state)
            groups = looked.where(F.col("rank").isNotNull()).groupBy("length", "cls", "rank")
            groups = groups.agg(F.count(F.lit(1)).alias("n"), F.max("own").alias("any"), F.min(order).alias("head")).where("n > 1").drop("n")
            groups = written(groups, "intervals")
            tried = written(looked.join(groups, ["length", "cls", "rank"], "left"), "tried")
            discard(looked)
            key = [F.col("length"), F.col("cls.a"), F.col("cls.b"), F.col("rank")]
            below = F.struct(F.xxhash64(*key).alias("a"), F.xxhash64(F.lit(1), *key).alias("b"))
            grown, ended = F.col("head").isNotNull(), F.col("own") & F.col("head").isNull()
            parts.append(tried.where(grown & F.col("any")).select(*_HERE, (F.col("length") + step).alias("length"), below.alias("cls"), "own"))
            left = tried.where(ended).select(*_HERE, "length", "cls", "own")
            beside = tried.where((~grown & ~F.col("own")) | (order == F.col("head"))).select(*_HERE, "length", "cls", F.lit(False).alias("own"))
            bases = written(left.select("length", "cls").distinct(), "bases")
            parts += [left, beside.join(bases, ["length", "cls"], "left_semi").select(*_HERE, "length", "cls", "own")]
        named = lambda rows, own: rows.select(*_HERE, F.lit(step).alias("length"), F.struct(F.col("rank").alias("a"), F.lit(0).cast("long").alias("b")).alias("cls"), F.lit(own).alias("own"))
        if state is None:
            parts.append(named(ranks, True))
        else:
            fresh = _at(ranks, levels[k + 1], F.lit(0), "left_anti")
            heads = levels[k + 1].groupBy("rank").agg(F.min(order).alias("head")).select("head.doc", "head.mark", "head.at")
            heads = _at(heads, ranks, F.lit(0), "inner").join(fresh.select("rank").distinct(), "rank", "left_semi")
            parts += [named(fresh, True), named(heads, False)]
        after = written(reduce(DataFrame.unionByName, parts), "longest")
        if state is not None:
            for df in (tried, groups, bases):
                discard(df)
        state = after
    return state.where("own").select(*_HERE, "length")


def _long_lines(docs: DataFrame, min_words: int, text: str, id: str) -> DataFrame:
    """(doc, mark, at, late, head): lines of ``min_words`` words or more that occur twice,
    whether as a later copy that goes, and whether as the first."""
    lines = F.transform(
        _lines(F.col("text")),
        lambda x, i: F.when(
            # so many words have as many letters and the gaps between them
            (F.length(x) >= 2 * min_words - 1) & (F.size(F.split(F.trim(F.regexp_replace(x, r"\s+", " ")), " ")) >= min_words),
            F.struct(i.alias("at"), F.xxhash64(x).alias("a"), F.xxhash64(F.lit(1), x).alias("b")),
        ),
    )
    rows = docs.select(F.col(id).cast("long").alias("doc"), F.col(text).alias("text")).where(F.col("text").isNotNull())
    held = rows.select(
        "doc", _text_mark(F.col("text")).alias("mark"), (F.size(_lines(F.col("text"))) == 1).alias("whole"),
        F.explode(F.filter(lines, lambda x: x.isNotNull())).alias("line"),
    )
    long = written(held.select("doc", "mark", "whole", "line.*").distinct(), "long-lines")
    order = F.struct(F.col("doc").isNotNull().alias("known"), "doc", "mark", "at", "whole")
    first = long.groupBy("a", "b").agg(F.min(order).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1")
    met = long.join(written(first, "long-firsts"), ["a", "b"])
    copy = F.col("whole") & F.col("first.whole")
    head = order == F.col("first")
    return met.select("doc", "mark", "at", (~head & ~copy).alias("late"), head.alias("head"))


def repeated_lines(
    docs: DataFrame,
    min_lines: int = MIN_LINES,
    text: str = "text",
    id: str = "doc_id",
    min_words: int | None = None,
    levels: list[DataFrame] | None = None,
) -> DataFrame:
    """(doc, mark, at, kept): every line of a repeated run of ``min_lines``, and with
    ``min_words`` every repeated line of that many words. Lines with ``kept`` false are the
    ones to delete: in a later copy, and in no first one. ``levels`` may be given where
    they are made already."""
    if min_lines < 1:
        raise ValueError("min_lines must be at least 1")
    levels = levels or suffix_levels(written(line_ids(docs, text, id), "lines"), min_lines)
    ranks = suffix_ranks(levels, min_lines)
    order = _order()
    # an interval of the suffix array at that depth; partial aggregation leaves one row per
    # interval and partition however many occurrences there are; written, so that the join
    # deals out both sides itself and may split a hot interval
    first = written(ranks.groupBy("rank").agg(F.min(order).alias("first")), "intervals")
    later = ranks.join(first, "rank").withColumn("late", order != F.col("first"))
    lines = F.explode(F.sequence("at", F.col("at") + (min_lines - 1))).alias("at")
    covered = later.select("doc", "mark", lines, "late", (~F.col("late")).alias("head"))
    if min_words is not None:
        covered = covered.unionByName(_long_lines(docs, min_words, text, id))
    return covered.groupBy("doc", "mark", "at").agg((F.max("head") | ~F.max("late")).alias("kept"))


def maximal_runs(
    docs: DataFrame, min_lines: int = MIN_LINES, text: str = "text", id: str = "doc_id", levels: list[DataFrame] | None = None
) -> DataFrame:
    """(doc, mark, start, end): maximal repeated runs of ``min_lines`` or more, end
    exclusive; each occurs whole a second time."""
    levels = levels or suffix_levels(written(line_ids(docs, text, id), "lines"))
    runs = longest_runs(levels).where(F.col("length") >= min_lines).withColumn("end", F.col("at") + F.col("length"))
    back = Window.partitionBy("doc", "mark").orderBy("at").rangeBetween(-1, -1)
    # a run that the one a line earlier contains is no maximal one
    held = runs.withColumn("before", F.max("end").over(back)).where(F.col("before").isNull() | (F.col("before") < F.col("end")))
    return held.select("doc", "mark", F.col("at").alias("start"), "end")


def dedup(
    docs: DataFrame,
    min_lines: int = MIN_LINES,
    text: str = "text",
    id: str = "doc_id",
    min_words: int | None = None,
    levels: list[DataFrame] | None = None,
) -> DataFrame:
    """``docs`` with ``text`` less the later copies of repeated line runs, and with
    ``__n_lines`` and ``__n_removed``. A text that loses all its lines becomes empty."""
    gone = (
        repeated_lines(docs, min_lines, text, id, min_words, levels)
        .where(~F.col("kept"))
        .groupBy("doc", "mark")
        .agg(F.collect_list("at").alias("__gone"))
        .withColumnsRenamed({"doc": "__doc", "mark": "__mark"})
    )
    body = F.col(text)
    joined = docs.join(
        gone, F.col(id).cast("long").eqNullSafe(F.col("__doc")) & (_text_mark(body) == F.col("__mark")), "left"
    )
    some = F.col("__gone").isNotNull()
    # the lines are a column of their own that two expressions use: within one, each line
    # kept would split the text again
    joined = joined.withColumn("__lines", F.when(some, _lines(body)))
    places = F.array_except(F.sequence(F.lit(1), F.size("__lines")), F.transform("__gone", lambda x: x + 1))
    left = F.transform(places, lambda p: F.element_at("__lines", p))
    count = F.when(some, F.size("__lines")).otherwise(F.size(_lines(body)))
    return (
        joined.withColumn("__n_lines", F.when(body.isNull(), F.lit(0)).otherwise(count).cast("long"))
        .withColumn("__n_removed", F.when(some, F.size("__gone")).otherwise(F.lit(0)).cast("long"))
        .withColumn(text, F.when(some, F.array_join(left, "\n")).otherwise(body))
        .drop("__doc", "__mark", "__gone", "__lines")
    )
