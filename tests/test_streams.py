"""Streams against the same computation over a table."""

import uuid

import pytest
from pyspark.sql import functions as F

from graphsieve.functions.scratch import new_path
from graphsieve.streaming.ingest import deduplicated, event_stream, late_rows, run_to_memory, run_to_table, sessions, sliding_edges, sliding_from_panes, tumbling_edges

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def folder(spark):
    path = new_path(spark)
    rows = [(i, f"2024-01-01 00:{i % 60:02d}:00", i % 3, "click" if i % 2 else "view", float(i), "{}") for i in range(50)]
    df = spark.createDataFrame(rows, EVENTS.replace("timestamp_ntz", "string")).withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    df.coalesce(1).write.parquet(path)
    df.limit(10).coalesce(1).write.mode("append").parquet(path)  # repeated events
    return path


def drained(spark, df, mode="complete"):
    return run_to_memory(df, f"t{uuid.uuid4().hex}", new_path(spark), mode)


def test_windows_count_every_event(spark, folder):
    for make, times in ((tumbling_edges, 1), (sliding_edges, 4)):
        got = drained(spark, make(event_stream(spark, folder)))
        assert got.agg(F.sum("mult")).first()[0] == 60 * times


def test_deduplicated_keeps_each_id_once(spark, folder):
    got = drained(spark, deduplicated(event_stream(spark, folder)), "append")
    assert got.count() == got.select("event_id").distinct().count() == 50


def test_sessions_and_late_rows(spark, folder):
    got = drained(spark, sessions(event_stream(spark, folder), "5 minutes"), "complete")
    assert got.agg(F.sum("events")).first()[0] == 60 and got.count() == 3
    # with a watermark of one second, the repeated early events come too late for windows that are closed
    strict = drained(spark, tumbling_edges(event_stream(spark, folder, "1 second"), "1 minute"), "append")
    assert strict.agg(F.sum("mult")).first()[0] < 60
    again = new_path(spark)
    for part in (spark.read.parquet(folder).filter("event_id >= 30"), *[spark.read.parquet(folder).filter("event_id < 5")] * 2):
        part.coalesce(1).write.mode("append").parquet(again)
    # a watermark holds from the second batch after the one that moved it
    counted = tumbling_edges(event_stream(spark, again, "1 second"), "1 minute").writeStream.format("memory").queryName(f"t{uuid.uuid4().hex}").outputMode("append")
    q = counted.option("checkpointLocation", new_path(spark)).trigger(availableNow=True).start()
    q.awaitTermination()
    assert late_rows(q) == 5


def at_rest(make, path, spark, *how):
    root = new_path(spark)
    return make(event_stream(spark, path)), f"{root}/table", f"{root}/progress", *how


def not_in_memory(*a, **b):
    raise AssertionError("rows came to the driver")


def test_streamed_sessions_do_not_come_to_the_driver(spark, folder, monkeypatch):
    from graphsieve.workloads import tables

    monkeypatch.setattr(tables, "run_to_memory", not_in_memory, raising=False)
    got = tables.QUERIES["stream_sessions"](spark, "/root/testdata/sf0.001")
    assert got.agg(F.sum("events")).first()[0] == spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    # two files are two batches: the last one's table is the whole
    out = run_to_table(*at_rest(lambda e: sessions(e, "5 minutes"), folder, spark, "complete"))
    assert out.agg(F.sum("events")).first()[0] == 60 and out.count() == 3
    assert spark.conf.get("spark.sql.streaming.stateStore.providerClass") == before


def test_streamed_hours_do_not_come_to_the_driver(spark, folder, monkeypatch):
    from graphsieve.workloads import tables

    monkeypatch.setattr(tables, "run_to_memory", not_in_memory, raising=False)
    got = tables.QUERIES["stream_tumbling_hours"](spark, "/root/testdata/sf0.001")
    assert got.agg(F.sum("events")).first()[0] == spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    # the second file's batch changes cells of the first's
    out = run_to_table(*at_rest(tumbling_edges, folder, spark, "update", tables.CELL))
    assert out.agg(F.sum("mult")).first()[0] == 60 and out.count() == out.select(*tables.CELL).distinct().count() == 6


def test_streamed_sliding_hours_do_not_come_to_the_driver(spark, folder, monkeypatch):
    from graphsieve.workloads import tables

    monkeypatch.setattr(tables, "run_to_memory", not_in_memory, raising=False)
    got = tables.QUERIES["stream_sliding_hours"](spark, "/root/testdata/sf0.001")
    assert got.agg(F.sum("events")).first()[0] == 4 * spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    panes = run_to_table(*at_rest(lambda e: tumbling_edges(e, "15 minutes"), folder, spark, "update", tables.CELL))
    got, want = sliding_from_panes(panes), drained(spark, sliding_edges(event_stream(spark, folder)))
    assert got.columns == want.columns and got.count() == want.count() and got.exceptAll(want).isEmpty()


def test_streamed_unique_events_do_not_come_to_the_driver(spark, folder, monkeypatch):
    from graphsieve.workloads import tables

    monkeypatch.setattr(tables, "run_to_memory", not_in_memory, raising=False)
    got = tables.QUERIES["stream_deduplicated"](spark, "/root/testdata/sf0.001")
    assert got.agg(F.sum("events")).first()[0] == spark.read.parquet("/root/testdata/sf0.001/events.parquet").select("event_id").distinct().count()
    out = run_to_table(*at_rest(deduplicated, folder, spark))
    assert out.count() == out.select("event_id").distinct().count() == 50
