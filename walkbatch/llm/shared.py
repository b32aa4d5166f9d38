"""What several operators share: scratch tables, word and shingle hashes, connected components."""

from __future__ import annotations

import ctypes
import gc
import uuid

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.sources.tables import shared_dir

SCRATCH: list[str] = []

M1, M2, M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def new_scratch(spark: SparkSession) -> str:
    path = f"{shared_dir(spark)}/walkbatch-{uuid.uuid4().hex}"
    SCRATCH.append(path)
    return path


def materialise(df: DataFrame) -> DataFrame:
    """Write a table to the shared folder and read it: cuts the lineage, and survives lost executors."""
    spark = df.sparkSession
    path = new_scratch(spark)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch = path
    return out


def materialise_bucketed(df: DataFrame, key: str) -> DataFrame:
    """Like `materialise`, in buckets of a key, as many as shuffles have partitions: joins on the key leave the table where it is."""
    spark, parts = df.sparkSession, shuffle_partitions(df.sparkSession)
    path, name = new_scratch(spark), f"walkbatch_{uuid.uuid4().hex}"
    df.repartition(parts, key).write.bucketBy(parts, key).option("path", path).saveAsTable(name)
    release(spark)
    out = spark.table(name)
    out.scratch, out.bucketed = path, name
    return out


def drop(df: DataFrame) -> None:
    """Delete a table that `materialise` made, once all that reads it is itself materialised; shuffle files go with it."""
    if hasattr(df, "bucketed"):
        df.sparkSession.sql(f"DROP TABLE {df.bucketed}")
    purge_scratch(df.sparkSession, [df.scratch])
    release(df.sparkSession)


def purge_scratch(spark: SparkSession, paths: list[str]) -> None:
    """Delete scratch tables. Only for callers who have written out the results that read them."""
    jvm = spark.sparkContext._jvm
    for at in paths:
        path = jvm.org.apache.hadoop.fs.Path(at)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of finished jobs: it does so once the driver has collected what refers to them.

    The driver's own freed memory goes back to the system too, where its C library can do that.
    """
    gc.collect()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)
    spark.sparkContext._jvm.System.gc()


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ (x >> np.uint64(30))) * M2
    x = (x ^ (x >> np.uint64(27))) * M3
    return x ^ (x >> np.uint64(31))


class WordHashes(dict):
    """Word bytes to a 64-bit hash, remembered for up to `bound` words."""

    def __init__(self, bound: int = 1 << 19) -> None:
        super().__init__()
        self.bound = bound

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.bound:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def text_words(text: str | None) -> list[bytes]:
    """Words `[^\\x20\\x09-\\x0D]+` after lower-casing A-Z: what bytes.lower and bytes.split do."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def shingle_set(words: list[bytes], width: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; of the whole sequence where it is shorter than one."""
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    if len(h) < width:
        acc = np.full(1, len(h), np.uint64)
        for x in h:
            acc = mix64(acc * M1 + x)
        return acc
    n = len(h) - width + 1
    acc = h[:n] * M1
    for i in range(1, width):
        acc = mix64(acc) * M1 + h[i : i + n]
    return np.unique(mix64(acc))


def local_roots(link: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """For each id the smallest id of its component in a boolean link matrix."""
    root = ids.copy()
    while True:
        near = np.where(link, root[None, :], root[:, None]).min(axis=1) if len(ids) else root
        near = np.minimum(near, root)
        if (near == root).all():
            return root
        root = near


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) as (root, node): one row for each node that isn't the smallest of its component."""
    nodes, ends = np.unique(np.concatenate((a, b)), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(nodes))
    while True:
        before = root.copy()
        low = np.minimum(root[x], root[y])
        np.minimum.at(root, x, low)
        np.minimum.at(root, y, low)
        np.minimum.at(root, before[x], low)
        np.minimum.at(root, before[y], low)
        root = root[root]
        if (root == before).all():
            break
    other = root != np.arange(len(nodes))
    return nodes[root[other]], nodes[other]


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, label) for each node of edges(a, b): the smallest node that can be reached.

    Each round points every node to its smallest neighbour, follows the pointers once more and contracts the graph to where
    they lead, so edges and nodes shrink from round to round; labels then go back through the rounds. Only grouped minima and
    joins; what a round makes is a table in the shared folder.
    """
    ends = F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")
    edges = materialise(edges.where("a <> b").select(*ends).distinct())
    rounds: list[DataFrame] = []
    while not rounds or not edges.isEmpty():
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = materialise(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("to")))
        up = near.select(F.col("node").alias("to"), F.col("to").alias("far"))
        near = materialise(near.join(up, "to").select("node", F.col("far").alias("to")))
        rounds.append(near)
        at = edges.join(near.select(F.col("node").alias("a"), F.col("to").alias("x")), "a").select("x", "b")
        at = at.join(near.select(F.col("node").alias("b"), F.col("to").alias("y")), "b").where("x <> y")
        edges = materialise(at.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
    labels = rounds.pop().withColumnRenamed("to", "label")
    for near in reversed(rounds):
        labels = near.join(labels.withColumnRenamed("node", "to"), "to", "left").select("node", F.coalesce("label", "to").alias("label"))
    return materialise(labels)


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
