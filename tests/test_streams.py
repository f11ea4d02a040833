"""Streams against their batch forms: sliding windows, sessions, resent rows, interval joins, late rows, imbalance."""

from datetime import datetime, timedelta

from pyspark.sql import functions as F

from groupdeal.streaming import streams

START = datetime(2024, 1, 1)
EVENTS = "event_id long, user_id long, ts timestamp, value double"


def at(minutes):
    return START + timedelta(minutes=minutes)


def files(spark, path, batches, schema):
    """One file a batch, named and dated in order, so that the stream reads them so."""
    import os
    import time

    for i, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(path)
        new = max((f for f in os.listdir(path) if f.endswith(".parquet")), key=lambda f: os.path.getmtime(os.path.join(path, f)))
        os.utime(os.path.join(path, new), (time.time() - 1000 + 10 * i,) * 2)
    return streams.stream_of(spark, path, schema)


def drained(stream, name, mode="append"):
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_sliding_windows_equal_batch(spark, tmp_path):
    rows = [(i, i % 3, at(7 * i), float(i)) for i in range(40)]
    stream = files(spark, str(tmp_path / "e"), [rows[:20], rows[20:]], EVENTS)
    drained(streams.work_by_window(stream, 2, "1 hour", "30 minutes"), "sliding", "complete")
    want = streams.work_by_window(spark.createDataFrame(rows, EVENTS), 2, "1 hour", "30 minutes")
    assert sorted(map(tuple, spark.table("sliding").collect())) == sorted(map(tuple, want.collect()))
    assert want.agg(F.sum("t")).first()[0] == 2 * sum(range(40))  # every row lies in two windows


def test_sessions(spark, tmp_path):
    rows = [(0, 1, at(0), 1.0), (1, 1, at(20), 1.0), (2, 1, at(100), 1.0), (3, 2, at(0), 1.0)]
    stream = files(spark, str(tmp_path / "s"), [rows[:2], rows[2:]], EVENTS)
    drained(streams.acquisition_runs(stream, "30 minutes"), "runs", "complete")
    assert sorted((r["user_id"], r["start"], r["n"]) for r in spark.table("runs").collect()) == [(1, at(0), 2), (1, at(100), 1), (2, at(0), 1)]


def test_resent_rows_count_once(spark, tmp_path):
    rows = [(0, 1, at(0), 1.0), (0, 1, at(5), 1.0), (1, 1, at(6), 1.0)]
    stream = files(spark, str(tmp_path / "r"), [rows, [(1, 1, at(8), 1.0), (2, 1, at(9), 1.0)]], EVENTS)
    drained(streams.without_resent(stream), "once")
    assert sorted(r["event_id"] for r in spark.table("once").collect()) == [0, 1, 2]


def test_interval_join(spark, tmp_path):
    asked = files(spark, str(tmp_path / "a"), [[(1, at(0)), (2, at(0)), (3, at(0))]], "query_id long, ts timestamp")
    answered = files(spark, str(tmp_path / "b"), [[(1, at(5)), (2, at(15)), (4, at(1))]], "query_id long, ts timestamp")
    drained(streams.matched_results(asked, answered, within="10 minutes"), "joined")
    assert [(r["query_id"], r["answered"]) for r in spark.table("joined").collect()] == [(1, at(5))]


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    batches = [[(0, 0, at(0), 1.0)], [(1, 0, at(600), 1.0)], [(2, 0, at(601), 1.0)], [(3, 0, at(10), 50.0)], [(4, 0, at(900), 1.0)]]
    stream = files(spark, str(tmp_path / "l"), batches, EVENTS)
    q = drained(streams.work_by_window(stream, 1, "1 hour", late="1 hour"), "late")
    assert streams.late_rows(q) == 1
    assert 50.0 not in {r["t"] for r in spark.table("late").collect()}


def test_imbalance_of_closed_windows(spark, tmp_path):
    batches = [[(0, 0, at(0), 3.0), (1, 1, at(1), 1.0)], [(2, 0, at(600), 1.0)], [(3, 0, at(601), 1.0)]]
    stream = files(spark, str(tmp_path / "i"), batches, EVENTS)
    seen = []
    sink = streams.imbalance_sink(2, lambda li, i: seen.extend(li.collect()))
    q = streams.work_by_window(stream, 2, "1 hour", late="1 hour").writeStream.outputMode("append").foreachBatch(sink).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert [(r["start"], r["t_avg"], r["li"]) for r in seen if r["start"] == at(0)] == [(at(0), 2.0, 0.5)]
