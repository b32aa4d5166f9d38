"""Streams: late rows, restarts, and the same walk after a restart."""

import duckdb
import pytest
from pyspark.sql import functions as F

from walkbatch.queries.streaming import ORACLES, QUERIES
from walkbatch.sources.tables import scratch_path
from walkbatch.streaming import streams

SF = "/root/testdata/sf0.001"


def test_rows_behind_the_watermark_are_dropped(spark):
    path, schema = scratch_path(spark), "event_id long, user_id long, ts timestamp, event_type string"
    batch = lambda rows: spark.createDataFrame(rows, "event_id long, user_id long, t string, event_type string").select("event_id", "user_id", F.col("t").cast("timestamp").alias("ts"), "event_type").coalesce(1).write.mode("append").parquet(path)
    stream = lambda: spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    batch([(1, 1, "2024-01-01 00:10:00", "a"), (2, 1, "2024-01-01 05:00:00", "a")])
    batch([(3, 1, "2024-01-01 09:00:00", "a")])
    batch([(4, 1, "2024-01-01 00:20:00", "a"), (5, 1, "2024-01-01 12:00:00", "a")])
    rows = streams.drain(streams.tumbling(stream()), "append").collect()
    assert sorted(r.n for r in rows)[:3] == [1, 1, 1] and sum(r.n for r in rows) <= 4


def test_walk_is_the_same_in_one_batch_or_many(spark):
    path = scratch_path(spark)
    for k in range(3):
        spark.range(k * 40, k * 40 + 40).select((F.col("id") % 7).alias("user_id")).coalesce(1).write.mode("append").parquet(path)
    last = lambda df: {r.user_id: (r.s.place, r.s.step) for r in df.groupBy("user_id").agg(F.max_by(F.struct("place", "step"), "step").alias("s")).collect()}
    many = last(streams.drain(streams.walking(spark.readStream.schema("user_id long").option("maxFilesPerTrigger", 1).parquet(path), 11), "update"))
    one = last(streams.drain(streams.walking(spark.readStream.schema("user_id long").parquet(path), 11), "update"))
    assert many == one and sum(s for _, s in one.values()) == 120


def test_sessions_are_all_there_and_none_meets_on_the_driver(spark, monkeypatch):
    """Equal to a plain count of gaps, without a memory sink, which collects its rows."""
    plain = streams.drain
    monkeypatch.setattr(streams, "drain", lambda stream, mode="append": plain(stream, mode) if mode == "append" else pytest.fail("a memory sink"))
    got = {tuple(r) for r in QUERIES["stream_session"](spark, SF).select("user_id", "start", "n").collect()}
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{SF}/events.parquet'")
    assert got == set(con.sql(f"SELECT user_id, start, n FROM ({ORACLES['stream_session']})").fetchall())
