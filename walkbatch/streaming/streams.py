"""Streams: event windows, late rows, duplicates, joins, and walkers that advance with each batch."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from walkbatch.functions.rng import mix32
from walkbatch.sources.tables import scratch_path


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files, ts as a timestamp."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run all that is there to its end, and return the result: Parquet in the shared folder, or a table for other modes."""
    spark = stream.sparkSession
    name = f"wb_{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", scratch_path(spark))
    if mode == "append":
        path = scratch_path(spark)
        writer.format("parquet").option("path", path).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def tumbling(events: DataFrame, width: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("ts", "0 seconds").groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))
    return rows.select(F.unix_seconds("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "2 hours", slide: str = "1 hour") -> DataFrame:
    return events.groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("n")).select(F.unix_seconds("window.start").alias("start"), "n")


def until_end(events: DataFrame, end: str = "9999-01-01") -> DataFrame:
    """The events and one row, null but for ts, behind all of them: the watermark then passes every window, and append mode
    gives all, those of the end too. Only for streams that are read in one batch, as later ones would be late.
    """
    spark, path = events.sparkSession, scratch_path(events.sparkSession)
    values = [F.lit(end if f.name == "ts" else None).cast(f.dataType).alias(f.name) for f in events.schema]
    spark.range(1).select(*values).coalesce(1).write.parquet(path)
    return events.unionByName(spark.readStream.schema(events.schema).parquet(path))


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    rows = events.withWatermark("ts", "0 seconds").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return rows.select("user_id", F.unix_micros("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


def with_users(events: DataFrame, users: DataFrame) -> DataFrame:
    """A stream meets a table."""
    return events.join(users, events.user_id == users.c_custkey)


def pairs_within(events: DataFrame, first: str, then: str, gap: str = "INTERVAL 1 HOUR") -> DataFrame:
    """Two streams: a `first` event and a `then` event of the same user up to a gap later."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.col("event_id").alias("first_id")).withWatermark("ta", "1 hour")
    b = events.where(F.col("event_type") == then).select(F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.col("event_id").alias("then_id")).withWatermark("tb", "1 hour")
    return a.join(b, F.expr(f"ua = ub AND tb > ta AND tb <= ta + {gap}")).select("first_id", "then_id")


def walking(events: DataFrame, n_vertices: int, seed: int = 1) -> DataFrame:
    """A walker for each user on a ring: each event moves it one step; its place and step count are state.

    Draws depend on (user, step) alone, so a restart from the checkpoint goes on with the same walk.
    """

    def advance(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        place, step = state.get if state.exists else (int(key[0]) % n_vertices, 0)
        for batch in batches:
            for _ in range(len(batch)):
                step += 1
                place = (place + (1 if int(mix32([key[0]], [step], seed)[0]) >> 31 else -1)) % n_vertices
        state.update((place, step))
        yield pd.DataFrame({"user_id": [key[0]], "place": [place], "step": [step]})

    return events.groupBy("user_id").applyInPandasWithState(advance, "user_id long, place long, step long", "place long, step long", "update", GroupStateTimeout.NoTimeout)
