"""Tables at rest: the given ones, scratch tables in the shared folder, and edge lists in other formats."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import IntegerType, StructField, StructType


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; a folder of our own where that is unset and all run in one JVM."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = "file://" + tempfile.mkdtemp(prefix="walkbatch-")
        spark.conf.set("spark.checkpoint.dir", at)
    return at.rstrip("/")


def scratch_path(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/walkbatch-core-{uuid.uuid4().hex}"


def cut(df: DataFrame, *partition_by: str) -> DataFrame:
    """Write and read again: ends the lineage, and outlives executors. What a loop carries from round to round goes here."""
    path = scratch_path(df.sparkSession)
    df.write.partitionBy(*partition_by).parquet(path) if partition_by else df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cut_bucketed(df: DataFrame, buckets: int, *keys: str) -> DataFrame:
    """Like `cut`, as a table in sorted buckets of `keys`: joins and cogroups on these keys leave it where it is.

    Joins read a bucketed table without an exchange only where it has as many buckets as shuffles have partitions, or more.
    """
    spark = df.sparkSession
    buckets = max(buckets, int(spark.conf.get("spark.sql.shuffle.partitions")))
    name = f"walkbatch_{uuid.uuid4().hex}"
    dealt = df.repartition(buckets, *keys).sortWithinPartitions(*keys)
    dealt.write.bucketBy(buckets, *keys).sortBy(*keys).option("path", scratch_path(spark)).saveAsTable(name)
    return spark.table(name)


class StepTable:
    """The steps of a run, each written once into a folder of its own; a loop goes on from what the last one reads."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.path, self.schema = spark, scratch_path(spark), None

    def add(self, rows: DataFrame, step: int) -> DataFrame:
        """Write a step's rows, which have no column `step`, and read them."""
        at = f"{self.path}/step={step}"
        rows.write.parquet(at)
        self.schema = rows.schema
        return self.spark.read.schema(rows.schema).parquet(at)

    def all(self) -> DataFrame:
        """All steps as one scan, with their numbers in `step`."""
        return self.spark.read.schema(StructType([*self.schema, StructField("step", IntegerType())])).parquet(self.path)


def write_edges(edges: DataFrame, path: str, format: str = "parquet", **options: str) -> str:
    """An edge list as Parquet, ORC, CSV or JSON."""
    edges.write.format(format).options(**options).save(path)
    return path


def read_edges(spark: SparkSession, path: str, format: str = "parquet", schema: str = "src long, dst long", **options: str) -> DataFrame:
    return spark.read.format(format).schema(schema).options(**options).load(path)
