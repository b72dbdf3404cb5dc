"""Streams whose rows are as many as the events."""

import datetime as dt

from coverage_rewriter.streaming import queries as Q


def at(day, minute=0):
    return dt.datetime(2024, 1, day) + dt.timedelta(minutes=minute)


def events_in_files(spark, folder, *files):
    """An events table of several files, read in the given order."""
    for rows in files:
        made = [(i, ts, user, kind, 1.0, "{}") for i, ts, user, kind in rows]
        kinds = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
        spark.createDataFrame(made, kinds).coalesce(1).write.mode("append").parquet(f"file://{folder}/events.parquet")


def sinks(spark):
    return {t.name for t in spark.catalog.listTables() if t.name.startswith("sink_")}


def test_sessions_of_earlier_times_in_later_files_count(spark, tmp_path):
    first = [(1, at(20), 1, "a"), (2, at(20, 30), 1, "a"), (3, at(21), 2, "a")]
    later = [(4, at(3), 3, "a"), (5, at(3, 59), 3, "b"), (6, at(20, 89), 1, "b"), (7, at(1), 4, "a")]
    events_in_files(spark, tmp_path, first, later, [(8, at(2), 4, "a")])
    before, kept = sinks(spark), spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    got = {(r.n, r.sessions) for r in Q.stream_coverage_session(spark, f"file://{tmp_path}").collect()}
    assert got == {(1, 3), (2, 1), (3, 1)}
    assert sinks(spark) == before  # a memory sink holds every session on the driver
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == kept


def test_dedup_over_files_keeps_no_event_on_the_driver(spark, tmp_path):
    rows = [(i, at(1 + i % 28), i % 5, "ab"[i % 2]) for i in range(40)]
    events_in_files(spark, tmp_path, rows[:20], rows[10:30], rows[25:])
    before = sinks(spark)
    got = {(r.event_type, r.n) for r in Q.stream_dedup(spark, f"file://{tmp_path}").collect()}
    assert got == {("a", 20), ("b", 20)}
    assert sinks(spark) == before
