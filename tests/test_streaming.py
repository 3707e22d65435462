"""Monitors over streams against the batch answer."""

import uuid

import pytest

from blameflow.streaming.monitor import dependency_conflicts, event_stream, hourly_mean, sessions, without_replays


@pytest.fixture
def events(spark, tmp_path):
    rows = [(1, "2024-01-01 00:10:00", 7, 1.0), (2, "2024-01-01 00:20:00", 7, 2.0), (2, "2024-01-01 00:20:00", 7, 2.0), (3, "2024-01-01 02:30:00", 7, 4.0), (4, "2024-01-01 00:15:00", 8, None), (5, "2024-01-01 00:40:00", 8, 3.0)]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, value double").selectExpr("event_id", "cast(ts as timestamp_ntz) ts", "user_id", "value")
    df.coalesce(1).write.parquet(str(tmp_path / "in"))
    return event_stream(spark, str(tmp_path / "in"), df.schema), df.selectExpr("event_id", "cast(ts as timestamp) ts", "user_id", "value")


def drained(df, tmp_path, mode):
    name = "t" + uuid.uuid4().hex
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return sorted(map(tuple, df.sparkSession.table(name).collect()))


def test_windows_and_sessions(events, tmp_path):
    stream, batch = events
    assert drained(hourly_mean(stream), tmp_path, "complete") == sorted(map(tuple, hourly_mean(batch).collect()))
    assert drained(hourly_mean(stream, "1 hour", "15 minutes"), tmp_path, "complete") == sorted(map(tuple, hourly_mean(batch, "1 hour", "15 minutes").collect()))
    assert drained(sessions(stream), tmp_path, "complete") == sorted(map(tuple, sessions(batch).collect()))


def test_replays_count_once(events, tmp_path):
    stream, batch = events
    assert [r[0] for r in drained(without_replays(stream), tmp_path, "append")] == [1, 2, 3, 4, 5]
    assert without_replays(batch).count() == 5


def test_dependency_conflicts(spark, tmp_path):
    rows = spark.createDataFrame([("a", "1"), ("a", "2"), ("a", None), ("b", "3"), ("b", "3"), (None, "4")], "name string, phone string")
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    found = drained(dependency_conflicts(stream, "name", "phone"), tmp_path, "update")
    assert len(found) == 1 and found[0][0] == "a" and {found[0][1], found[0][2]} == {"1", "2"}
