"""Regrouping walkers by partition: counts, places, the array of shuffled positions and the way back.

A Spark exchange does the work on the fast path; these forms make the two scans, the stable order and implicit identity visible.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def count_per_bin(walkers: DataFrame, vp: Column, block: int = 1024) -> DataFrame:
    """First scan: walkers of each block of consecutive ids in each partition."""
    return walkers.groupBy(F.floor(F.col("wid") / block).alias("block"), vp.alias("vp")).agg(F.count("*").alias("n"))


def count_then_place(walkers: DataFrame, vp: Column, block: int = 1024) -> DataFrame:
    """(wid, vid, vp, position): running sums of the counts give each block its place in each bin; ids keep their order."""
    counts = count_per_bin(walkers, vp, block)
    # The table of counts has blocks times bins rows; sums run within a bin, and over the bins' totals.
    bins = counts.groupBy("vp").agg(F.sum("n").alias("n")).select(F.col("vp").alias("v"), (F.sum("n").over(W.orderBy("vp")) - F.col("n")).alias("bin_at"))
    starts = counts.select("block", "vp", (F.sum("n").over(W.partitionBy("vp").orderBy("block")) - F.col("n")).alias("block_at"))
    starts = starts.join(bins, F.col("vp") == F.col("v")).select("block", "vp", (F.col("bin_at") + F.col("block_at")).alias("start"))
    rows = walkers.select("wid", "vid", vp.alias("vp"), F.floor(F.col("wid") / block).alias("block"))
    rank = F.row_number().over(W.partitionBy("block", "vp").orderBy("wid")) - 1
    return rows.withColumn("rank", rank).join(starts, ["block", "vp"]).select("wid", "vid", "vp", (F.col("start") + F.col("rank")).cast("long").alias("position"))


def two_level(walkers: DataFrame, group: Column, vp: Column, parts: int) -> DataFrame:
    """Outer bins by exchange, inner ones by a sort within the task: no second exchange."""
    return walkers.select("wid", "vid", group.alias("bin"), vp.alias("vp")).repartition(parts, "bin").sortWithinPartitions("bin", "vp", "wid")


def reverse_shuffle(shuffled: DataFrame, stops: DataFrame) -> DataFrame:
    """Next stops in walker order: shuffled(wid, position) met by stops(position, vid), the positions of which are all we know."""
    return shuffled.select("wid", "position").join(stops, "position").select("wid", "vid")


def to_blocks(walkers: DataFrame, bits: int = 10) -> DataFrame:
    """Walkers without ids: rows of 2^bits consecutive walkers, the id implied by the place. walkers must be dense from 0."""
    rows = walkers.groupBy(F.shiftright("wid", bits).alias("block")).agg(F.array_sort(F.collect_list(F.struct("wid", "vid"))).alias("s"))
    return rows.select("block", F.transform("s", lambda x: x["vid"]).alias("vids"))


def from_blocks(blocks: DataFrame, bits: int = 10) -> DataFrame:
    return blocks.select(F.posexplode("vids").alias("at", "vid"), "block").select((F.col("block") * (1 << bits) + F.col("at")).alias("wid"), "vid")
