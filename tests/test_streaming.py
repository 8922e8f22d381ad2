"""Lateness and state of streams, batch by batch."""

from __future__ import annotations

import datetime as dt

import pytest

from ctxrank.streaming import events as E

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def write(spark, path, batches):
    for i, rows in enumerate(batches):
        data = [(n, dt.datetime(2024, 1, 1) + dt.timedelta(hours=h), u, "view", v, '{"k": %d}' % u) for n, h, u, v in rows]
        spark.createDataFrame(data, SCHEMA).coalesce(1).write.mode("append").parquet(f"{path}/{i}")


def test_rows_later_than_the_watermark_are_dropped(spark, tmp_path):
    write(spark, f"{tmp_path}/in", [[(1, 0, 1, 1.0), (2, 1, 1, 1.0)], [(3, 100, 1, 1.0)], [(6, 101, 1, 1.0)], [(4, 0, 1, 1.0)], [(5, 200, 1, 1.0)]])
    stream = E.read(spark, f"{tmp_path}/in/*", "events")
    got = {(r.start.day, r.n) for r in E.run(E.windowed(E.with_lateness(stream, "1 hour"), "tumbling", "1 day")).collect()}
    assert (1, 2) in got and (1, 3) not in got


def test_user_interest_decays(spark, tmp_path):
    write(spark, f"{tmp_path}/in", [[(1, 0, 3, 8.0)], [(2, 24, 3, 1.0)]])
    got = [(r.user_id, r.concept, r.weight) for r in E.run(E.user_context(E.read(spark, f"{tmp_path}/in/*", "events"), 16), "update").collect()]
    assert (3, 3, 5.0) in got and (3, 3, 8.0) in got


def test_index_delta_reads_a_folder_of_files(spark, tmp_path):
    from ctxrank.operator_queries import QUERIES

    data = [(1, "Rain, rain and WIND"), (2, "wind"), (3, None), (4, "and sun"), (5, ""), (6, "sun sun wind")]
    spark.createDataFrame([(i, t, "en", "s", 0) for i, t in data], "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.term: r.df for r in QUERIES["index_delta"](spark, str(tmp_path)).collect()}
    assert got == {"rain": 1, "and": 2, "wind": 3, "sun": 2}


@pytest.mark.parametrize("name", ["session_events", "stream_dedup", "stream_static_join", "tumbling_events", "stream_interval_join"])
def test_streams_keep_no_rows_on_the_driver_and_read_folders(spark, small, tmp_path, name):
    from ctxrank.operator_queries import QUERIES
    from ctxrank.sources.tables import table

    for t in ("events", "customer"):
        table(spark, small, t).repartition(4).write.parquet(f"{tmp_path}/{t}.parquet")
    got = QUERIES[name](spark, str(tmp_path))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "FileScan" in plan and "LocalTableScan" not in plan
    assert got.count() > 0 and sorted(map(repr, got.collect())) == sorted(map(repr, QUERIES[name](spark, small).collect()))


def test_complete_results_over_several_batches_are_the_last(spark, tmp_path):
    write(spark, f"{tmp_path}/in", [[(1, 0, 1, 1.0)], [(2, 1, 1, 1.0), (3, 2, 2, 1.0)], [(4, 3, 1, 1.0)]])
    counts = E.read(spark, f"{tmp_path}/in/*", "events").groupBy("user_id").count()
    assert sorted(map(tuple, E.run(counts, "complete").collect())) == sorted(map(tuple, E.run(counts, "complete", "memory").collect())) == [(1, 3), (2, 1)]
    assert sorted(map(tuple, E.run(counts, "update").collect())) == [(1, 1), (1, 2), (1, 3), (2, 1)]
