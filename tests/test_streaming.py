"""Streams give what batches give, survive a restart, drop rows later than the watermark, and wait for early ones."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from ecoroute.operators import lines
from ecoroute.streaming import trips as s


@pytest.fixture(scope="module")
def feed(spark, sf, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("feed") / "events")
    s.split_by_hour(spark.read.parquet(f"{sf}/events.parquet"), folder, hours=240)
    return folder


def collected(spark, stream, mode, name):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    rows = spark.table(name).collect()
    q.stop()
    return rows


def test_hourly_totals_equal_batch(spark, sf, feed):
    got = collected(spark, s.hourly(s.read_events(spark, feed)), "complete", "hourly")
    batch = spark.read.parquet(f"{sf}/events.parquet").groupBy(F.window(F.col("ts").cast("timestamp"), "1 hour").alias("w")).count()
    assert {(r["start"], r["n"]) for r in got} == {(r["w"]["start"], r["count"]) for r in batch.collect()}


def test_sessions_and_once(spark, sf, feed):
    n = spark.read.parquet(f"{sf}/events.parquet").count()
    assert sum(r["n_steps"] for r in collected(spark, s.sessions(s.read_events(spark, feed)), "complete", "sessions")) == n
    twice = s.read_events(spark, feed)
    assert len(collected(spark, s.once(twice.union(s.read_events(spark, feed))), "append", "once")) == n


def test_restart_is_exactly_once(spark, feed, sf, tmp_path):
    sink, mark = str(tmp_path / "sink"), str(tmp_path / "mark")
    for _ in range(2):
        s.run_once(s.read_events(spark, feed), mark, sink)
    assert spark.read.parquet(sink).count() == spark.read.parquet(f"{sf}/events.parquet").count()


def test_revision_follows_the_costs_so_far(spark, tmp_path):
    rs = [lines.Regime(np.array([4.0, 3, 5]), np.array([1.0, 2, 1])), lines.Regime(np.array([6.0, 2, 2]), np.array([1.0, -1, 2]))]
    rows = [(1, 1, 4.5), (1, 2, 4.0), (1, 3, 5.5), (2, 1, 7.0), (2, 2, 1.0), (2, 2, 1.0)]
    spark.createDataFrame(rows, "trip_id long, pos int, energy_mwh double").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("trip_id long, pos int, energy_mwh double").parquet(str(tmp_path / "in"))
    got = {(r["trip_id"], r["pos"]): r for r in collected(spark, s.revise(stream, rs), "append", "revised")}
    assert set(got) == {(1, 2), (1, 3), (2, 2)}
    assert got[1, 2]["regime"] == 0 and got[1, 3]["total_mwh"] == pytest.approx(14) and got[2, 2]["regime"] == 1 and got[2, 2]["vf"] == pytest.approx(1)


def test_revision_waits_for_a_row_that_comes_a_batch_late(spark, tmp_path):
    rs = [lines.Regime(np.array([4.0, 3, 5]), np.array([1.0, 2, 1])), lines.Regime(np.array([6.0, 2, 2]), np.array([1.0, -1, 2]))]
    kind, folder = "trip_id long, pos int, energy_mwh double", str(tmp_path / "in")
    for rows in ([(1, 1, 4.5), (1, 3, 5.5)], [(1, 2, 4.0), (1, 1, 99.0)]):
        spark.createDataFrame(rows, kind).coalesce(1).write.mode("append").parquet(folder)
        s.run_once(s.revise(spark.readStream.schema(kind).parquet(folder), rs), str(tmp_path / "mark"), str(tmp_path / "out"))
    got = {r["pos"]: r for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert set(got) == {2, 3} and got[3]["total_mwh"] == pytest.approx(14)


def test_rows_later_than_the_watermark_are_dropped(spark, tmp_path):
    kind, folder = "user_id long, event_id long, ts timestamp", str(tmp_path / "in")
    sent = []
    for rows in (["2024-01-02 10:00:00", "2024-01-02 20:00:00"], ["2024-01-02 09:00:00", "2024-01-02 20:30:00"], ["2024-01-04 00:00:00"]):
        data = [(1, len(sent) + k, x) for k, x in enumerate(rows)]
        sent += data
        spark.createDataFrame(data, "user_id long, event_id long, ts string").selectExpr("user_id", "event_id", "cast(ts as timestamp) ts").coalesce(1).write.mode("append").parquet(folder)
        stream = spark.readStream.schema(kind).parquet(folder).withWatermark("ts", "2 hours")
        hours = stream.groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
        s.run_once(hours.select(F.col("window.start").alias("start"), "n"), str(tmp_path / "mark"), str(tmp_path / "out"))
    got = {str(r["start"]): r["n"] for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert got == {"2024-01-02 10:00:00": 1, "2024-01-02 20:00:00": 2}  # 09:00 came eleven hours after 20:00


def test_stream_meets_the_network_and_keeps_rebates(spark, tmp_path):
    kind, folder = "segment_id int, energy_mwh double", str(tmp_path / "in")
    net = spark.createDataFrame([(1, 0, 1, 5.0), (2, 1, 2, 6.0)], "segment_id int, src int, dst int, length_m double")
    for rows in ([(1, 5.0), (2, -3.0)], [(1, -1.0), (9, 2.0)]):
        spark.createDataFrame(rows, kind).coalesce(1).write.mode("append").parquet(folder)
        s.keep_rebates(spark.readStream.schema(kind).parquet(folder), str(tmp_path / "mark"), str(tmp_path / "kept"))
    last = {r["segment_id"]: (r["min_mwh"], r["n"]) for r in spark.read.parquet(str(tmp_path / "kept" / "version=1")).collect()}
    assert last == {1: (-1.0, 2), 2: (-3.0, 1), 9: (2.0, 1)}
    got = collected(spark, s.attach(spark.readStream.schema(kind).parquet(folder), net), "append", "attached")
    assert sorted((r["segment_id"], r["dst"]) for r in got if r["dst"]) == [(1, 1), (1, 1), (2, 2)] and len(got) == 4
