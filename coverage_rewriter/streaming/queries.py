"""Coverage over streams: windowed counts, mergeable histograms, rules and alarms.

``events`` is replayed as a file stream. Its timestamps have no zone, which watermarks
refuse, so they are read as UTC. Results are collected through a memory sink and come back
as a DataFrame; the same streams write to any other sink."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import entry_index, micros
from ..operators.registry import Registry
from ..plans.model import raised
from ..sources.roundtrip import shared_folder
from ..sources.tables import table

QUERIES = Registry()


def event_stream(spark: SparkSession, sf: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream of files, timestamps as instants."""
    schema = table(spark, sf, "events").schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet")
    # a table may be one file or a folder of files; the stream reader takes a pattern for both
    raw = stream.parquet(f"{sf}/events.parquet*")
    return raw.withColumn("ts", F.timestamp_micros(micros(F.col("ts"), schema["ts"].dataType)))


def replayed(spark: SparkSession, sf: str, arrival: Column, batches: int) -> DataFrame:
    """The events as a stream of ``batches`` micro-batches; ``arrival`` tells in which one,
    from 0, an event comes, whatever its own time is."""
    events = table(spark, sf, "events")
    folder = f"{shared_folder(spark)}/replay-{uuid.uuid4().hex}"
    for n in range(batches):  # one after the other: the source takes files in the order they were made
        events.where(arrival == n).coalesce(1).write.parquet(f"{folder}/{n}")
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(folder)
    return stream.withColumn("ts", F.timestamp_micros(micros(F.col("ts"), events.schema["ts"].dataType)))


def drain(result: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there and return what the sink holds."""
    spark = result.sparkSession
    name = f"sink_{uuid.uuid4().hex}"
    place = f"{shared_folder(spark)}/stream-{name}"
    query = (
        result.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", place).trigger(availableNow=True).start()
    )
    query.awaitTermination()
    return spark.table(name)


#: State as large as the events lies in RocksDB, of which a worker holds a bounded part in memory.
_STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
}


@contextmanager
def _state_on_disk(spark: SparkSession) -> Iterator[None]:
    """Streams started inside keep their state so; the session's own settings come back."""
    before = {name: spark.conf.get(name, None) for name in _STATE}
    for name, value in _STATE.items():
        spark.conf.set(name, value)
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


def _folded(result: DataFrame, mode: str, fold: Callable[[DataFrame], DataFrame]) -> list[DataFrame]:
    """Run a stream with as many rows as the events over what is there: each batch is folded
    to a few rows on the workers and written. Returns what each batch wrote."""
    spark, parts = result.sparkSession, {}
    folder = f"{shared_folder(spark)}/folded-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        rows = fold(batch).coalesce(1)
        # a batch that is run again overwrites its own part: effects are exactly once
        rows.write.mode("overwrite").parquet(f"{folder}/data/batch={number}")
        parts[number] = rows.schema

    with _state_on_disk(spark):
        stream = result.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{folder}/log")
        query = stream.trigger(availableNow=True).start()
    query.awaitTermination()
    return [spark.read.schema(schema).parquet(f"{folder}/data/batch={n}") for n, schema in sorted(parts.items())]


@QUERIES.query(
    "stream_coverage_tumbling",
    "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
)
def stream_coverage_tumbling(spark, sf):
    counted = event_stream(spark, sf).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    us = F.unix_micros("window.start")
    return drain(counted.select(us.alias("us"), "event_type", "n"), "complete").select(_day("us").alias("day"), "event_type", "n")


def _day(column: str):
    """Calendar day (UTC) of microseconds, whatever the session's time zone is."""
    return F.date_format(F.date_add(F.lit("1970-01-01").cast("date"), F.floor(F.col(column) / 86_400_000_000).cast("int")), "yyyy-MM-dd")


@QUERIES.query(
    "stream_coverage_sliding",
    "SELECT (h * 6)::BIGINT AS start_hour, event_type, count(*) AS n FROM (SELECT event_type, unnest(range(floor(epoch_us(ts) / 21600000000)::BIGINT - 3, floor(epoch_us(ts) / 21600000000)::BIGINT + 1)) AS h FROM events) GROUP BY 1, 2",
)
def stream_coverage_sliding(spark, sf):
    counted = (
        event_stream(spark, sf).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 day", "6 hours"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    )
    hour = (F.unix_micros("window.start") / 3_600_000_000).cast("long")
    return drain(counted.select(hour.alias("start_hour"), "event_type", "n"), "complete")


@QUERIES.query(
    "stream_coverage_session",
    "WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), "
    "s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM o) "
    "SELECT n, count(*) AS sessions FROM (SELECT user_id, g, count(*) AS n FROM s GROUP BY 1, 2) GROUP BY 1",
)
def stream_coverage_session(spark, sf):
    """Sessions by length. A batch's sink counts them on the workers; no session comes to the
    driver. In this mode every batch holds all sessions so far, so the last one's counts stand.
    There is no watermark: it would drop what later files hold of earlier times."""
    counted = event_stream(spark, sf).groupBy(F.session_window("ts", "1 hour"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    sizes = lambda batch: batch.groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))
    return _folded(counted.select("user_id", "n"), "complete", sizes)[-1]


#: Fixed thresholds of the streamed axis: bounds are set when the stream starts.
_START, _STEP, _POINTS = 150.0, 10.0, 16


@QUERIES.query(
    "stream_histogram_merge",
    "SELECT b::INTEGER AS b, count(*) AS total, count(*) FILTER (event_type = 'purchase') AS n1 FROM (SELECT event_type, len(list_filter(range(16), lambda i: NOT (value > (150.0::DOUBLE - 10.0::DOUBLE * i::DOUBLE)))) AS b FROM events) WHERE b < 16 GROUP BY 1",
)
def stream_histogram_merge(spark, sf):
    """Histograms add up: each micro-batch's is merged into the table of all before it."""
    folder = f"{shared_folder(spark)}/histogram-{uuid.uuid4().hex}"

    def merge(batch: DataFrame, number: int) -> None:
        # a batch that is run again overwrites its own part: effects are exactly once
        _batch_histogram(batch).write.mode("overwrite").parquet(f"{folder}/data/batch={number}")

    query = (
        event_stream(spark, sf).writeStream.foreachBatch(merge).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    )
    query.awaitTermination()
    parts = spark.read.schema("b int, total long, n1 long, batch int").parquet(f"{folder}/data")
    return parts.where("b IS NOT NULL").groupBy("b").agg(F.sum("total").alias("total"), F.sum("n1").alias("n1"))


def _batch_histogram(batch: DataFrame) -> DataFrame:
    """(b, total, n1) of a batch; b is null for values that no threshold takes."""
    index = entry_index(F.col("value"), ">", _START, _STEP, _POINTS)
    return batch.select(index.alias("b"), "event_type").groupBy("b").agg(
        F.count(F.lit(1)).alias("total"), F.count_if(F.col("event_type") == "purchase").alias("n1")
    )


@QUERIES.query(
    "stream_rewrite_per_batch",
    "WITH e AS (SELECT event_id % 4 AS a, event_type, len(list_filter(range(16), lambda i: NOT (value > (150.0::DOUBLE - 10.0::DOUBLE * i::DOUBLE)))) AS b FROM events), "
    "h AS (SELECT n AS batch, i AS b, count(*) FILTER (a <= n AND e.b <= i) AS total, count(*) FILTER (a <= n AND e.b <= i AND event_type = 'purchase') AS n1 "
    "FROM e, (SELECT unnest(range(4)) AS n), (SELECT unnest(range(16)) AS i) GROUP BY 1, 2), "
    "k AS (SELECT batch, total AS before, (n1 * 125 + 99) // 100 AS k FROM h WHERE b = 0), "
    "ok AS (SELECT batch, min(h.b) AS b FROM h JOIN k USING (batch) WHERE n1 >= k GROUP BY 1), "
    "out AS (SELECT n AS batch, bool_or(a <= n AND b = 16) AS regrid FROM e, (SELECT unnest(range(4)) AS n) GROUP BY 1) "
    "SELECT batch::INTEGER AS batch, before, ok.b::INTEGER AS b, h.total, regrid FROM k JOIN out USING (batch) LEFT JOIN ok USING (batch) LEFT JOIN h ON h.batch = k.batch AND h.b = ok.b",
)
def stream_rewrite_per_batch(spark, sf):
    """The rewriting after each of four micro-batches, from the histogram merged so far:
    (batch, before, b, total, regrid). ``regrid`` tells that values lie past the axis, whose
    bounds were set when the stream started, so that a new grid would reach further."""
    folder = f"{shared_folder(spark)}/histogram-{uuid.uuid4().hex}"

    def walk(batch: DataFrame, number: int) -> None:
        _batch_histogram(batch).write.mode("overwrite").parquet(f"{folder}/data/batch={number}")
        parts = spark.read.schema("b int, total long, n1 long, batch int").parquet(f"{folder}/data").where(F.col("batch") <= number)
        merged = {r.b: (r.total, r.n1) for r in parts.groupBy("b").agg(F.sum("total").alias("total"), F.sum("n1").alias("n1")).collect()}  # one row per index
        total, n1, grid = 0, 0, []
        for i in range(_POINTS):
            total, n1 = total + merged.get(i, (0, 0))[0], n1 + merged.get(i, (0, 0))[1]
            grid.append((total, n1))
        bound = raised(grid[0][1], 25)
        cell = next((i for i, (_, n) in enumerate(grid) if n >= bound), None)
        row = (grid[0][0], cell, None if cell is None else grid[cell][0], None in merged)
        spark.createDataFrame([row], "before long, b int, total long, regrid boolean").write.mode("overwrite").parquet(f"{folder}/answers/batch={number}")

    query = (
        replayed(spark, sf, F.col("event_id") % 4, 4)
        .writeStream.foreachBatch(walk).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    )
    query.awaitTermination()
    return spark.read.schema("before long, b int, total long, regrid boolean, batch int").parquet(f"{folder}/answers").select("batch", "before", "b", "total", "regrid")


@QUERIES.query(
    "stream_late_dropped",
    "WITH e AS (SELECT epoch_us(ts) AS us, event_id % 10 AS lot, event_id % 10 = 0 AS late, floor(epoch_us(ts) / 86400000000)::BIGINT * 86400000000 AS day FROM events), "
    "w AS (SELECT max(us) FILTER (lot > 1) // 1000 - 3600000 AS upto, max(us) // 1000 - 3600000 AS last FROM e) "
    "SELECT day AS us, count(*) AS n, count(*) FILTER (late) AS n_late FROM e, w "
    "WHERE (day + 86400000000) // 1000 <= last AND (NOT late OR (day + 86400000000) // 1000 > upto) GROUP BY 1",
)
def stream_late_dropped(spark, sf):
    """Days of which the watermark allows no more events: nine of ten events come in order in
    three batches, the tenth ones late in a fourth, when most of their days are closed.

    What is late is told by the watermark that the batch before ended with, that is by the
    two batches before that; the third one brings some events of the second half."""
    events = table(spark, sf, "events")
    at = micros(F.col("ts"), events.schema["ts"].dataType)
    span = events.agg(F.min(at).alias("lo"), F.max(at).alias("hi")).first()
    lot, second = F.col("event_id") % 10, at > (span.lo + span.hi) // 2
    stream = replayed(spark, sf, F.when(lot == 0, 3).when(second & (lot == 1), 2).when(second, 1).otherwise(0), 4)
    late = lot == 0
    counted = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"), F.count_if(late).alias("n_late"))
    return drain(counted.select(F.unix_micros("window.start").alias("us"), "n", "n_late"), "append")


@QUERIES.query("stream_dedup", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def stream_dedup(spark, sf):
    """Every event arrives twice; the second one is ignored. What a batch lets through is
    counted on the workers; no event comes to the driver."""
    events = event_stream(spark, sf)
    twice = events.withColumn("again", F.explode(F.array(F.lit(0), F.lit(1)))).withWatermark("ts", "365 days")
    once = twice.dropDuplicatesWithinWatermark(["event_id"])
    types = lambda batch: batch.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    parts = _folded(once.select("event_id", "event_type"), "append", types)
    return reduce(DataFrame.unionByName, parts).groupBy("event_type").agg(F.sum("n").alias("n"))


#: Rules for the stream: least rows per event type.
RULES = [("purchase", 100), ("error", 1_000_000)]


@QUERIES.query(
    "stream_static_rules",
    "SELECT event_type, count(*) AS n, (count(*) >= max(k)) AS holds FROM events JOIN (VALUES ('purchase', 100), ('error', 1000000)) AS r(t, k) ON event_type = t GROUP BY 1",
)
def stream_static_rules(spark, sf):
    rules = spark.createDataFrame(RULES, "event_type string, k long")
    joined = event_stream(spark, sf).join(rules, "event_type")
    counted = joined.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.max("k").alias("k"))
    return drain(counted, "complete").select("event_type", "n", (F.col("n") >= F.col("k")).alias("holds"))


@QUERIES.query("stream_stateful_alarm", "SELECT event_type, count(*) AS n, count(*) < 2000 AS alarm FROM events GROUP BY 1")
def stream_stateful_alarm(spark, sf):
    """Running count per value kept as custom state; alarm while it is below the rule."""

    def count(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen = state.get[0] if state.exists else 0
        seen += sum(len(b) for b in batches)
        state.update((seen,))
        yield pd.DataFrame({"event_type": [key[0]], "n": [seen], "alarm": [seen < 2000]})

    counted = (
        event_stream(spark, sf)
        .select("event_type")
        .groupBy("event_type")
        .applyInPandasWithState(count, "event_type string, n long, alarm boolean", "seen long", "update", "NoTimeout")
    )
    last = F.max(F.struct("n", "alarm")).alias("s")
    return drain(counted, "update").groupBy("event_type").agg(last).select("event_type", "s.n", "s.alarm")
