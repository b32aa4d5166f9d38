"""Near-duplicate embeddings by cross-polytope hashing.

A table rotates vectors by three rounds of random signs and fast Hadamard transforms and takes the largest coordinate with
its sign; several of these make a bucket. Each vector also enters the bucket next to its own, where the closest decision
falls the other way. Vectors of one bucket are compared in blocks, in double precision; a pair counts in the first bucket
that both are in and nowhere else, so neither pairs nor repeats leave the kernel, only link counts and local components.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkbatch.llm.shared import M1, connected_components, local_roots, materialise, mix64, shuffle_partitions

#: Vectors in a block; a bucket of more is compared in pairs of blocks.
BLOCK = 128


def hadamard(x: np.ndarray) -> np.ndarray:
    """The normalised Walsh-Hadamard transform of each row; the width is a power of 2."""
    n, d = x.shape
    step = 1
    while step < d:
        y = x.reshape(n, d // (2 * step), 2, step)
        x = np.stack((y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]), axis=2).reshape(n, d)
        step *= 2
    return x / math.sqrt(d)


def bucket_codes(x: np.ndarray, tables: int, hashes: int, seed: int = 1) -> np.ndarray:
    """(n, tables, 2) bucket numbers of unit rows: their own bucket and the nearest other one."""
    n, dim = x.shape
    d = 1 << max(0, dim - 1).bit_length()
    x = np.pad(x, ((0, 0), (0, d - dim)))
    out = np.zeros((n, tables, 2), np.uint64)
    for t in range(tables):
        codes, seconds, gaps = [], [], []
        for k in range(hashes):
            rng = np.random.Generator(np.random.PCG64([seed, t, k, dim]))
            y = x
            for _ in range(3):
                y = hadamard(y * rng.choice((-1.0, 1.0), d))
            size = np.abs(y)
            at = np.argmax(size, axis=1)
            rows = np.arange(n)
            top = size[rows, at].copy()
            size[rows, at] = -1
            near = np.argmax(size, axis=1) if d > 1 else at
            codes.append(2 * at + (y[rows, at] < 0))
            seconds.append(2 * near + (y[rows, near] < 0))
            gaps.append(top - size[rows, near])
        change = np.argmin(np.array(gaps), axis=0)
        for probe in range(2):
            acc = np.full(n, (dim * 1009 + t) % (1 << 62), np.uint64)
            for k in range(hashes):
                c = np.where((change == k) & (probe == 1), seconds[k], codes[k])
                acc = mix64(acc * M1 + c.astype(np.uint64))
            out[:, t, probe] = acc
    return out


def _vectors(column: pa.Array) -> Iterator[np.ndarray | None]:
    """Doubles of each row, or None where it is null, empty, zero, or holds what is not a finite number."""
    for x in column:
        v = x.as_py()
        if not v or any(c is None for c in v):
            yield None
            continue
        v = np.array(v, np.float64)
        yield v if np.isfinite(v).all() and v.any() else None


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A key of each vector's components, and the vector as bytes; null where it can't link."""
    for batch in batches:
        data = [None if v is None else (v + 0.0).tobytes() for v in _vectors(batch.column(1))]
        keys = [(None, None) if b is None else divmod(xxhash.xxh3_128_intdigest(b), 1 << 64) for b in data]
        half = [pa.array([None if k[i] is None else k[i] - (1 << 63) for k in keys], pa.int64()) for i in (0, 1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), *half, pa.array(data, pa.binary())], names=["vec", "k1", "k2", "v"])


def _codes(tables: int, hashes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data = batch.column(2).to_pylist()
            codes: list[bytes] = [b""] * len(data)
            for size in sorted({len(b) for b in data}):
                at = [i for i, b in enumerate(data) if len(b) == size]
                x = np.frombuffer(b"".join(data[i] for i in at), np.float64).reshape(len(at), size // 8)
                x = x / np.abs(x).max(axis=1, keepdims=True)
                x = x / np.linalg.norm(x, axis=1, keepdims=True)
                for i, c in zip(at, bucket_codes(x, tables, hashes), strict=True):
                    codes[i] = c.tobytes()
            lists = [np.frombuffer(c, np.int64).tolist() for c in codes]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(lists, pa.list_(pa.int64()))], names=["vec", "copies", "v", "codes"])

    return run


def unit_rows(data: list[bytes]) -> np.ndarray:
    x = np.frombuffer(b"".join(data), np.float64).reshape(len(data), -1)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _compare(threshold: float):
    """Rows sorted by bucket and pair of blocks; one row for each vector with links that count here."""

    def flush(key: tuple, rows: list[tuple]) -> pa.RecordBatch:
        bucket, i, j = key
        ids, block, copies, table = (np.array([r[k] for r in rows], np.int64) for k in range(4))
        x = unit_rows([r[4] for r in rows])
        link = np.triu(x @ x.T >= threshold, 1)
        if i != j:
            link &= block[:, None] != block[None, :]
        a, b = np.nonzero(link)
        if len(a):
            codes = np.array([r[5] for r in rows], np.int64).reshape(len(rows), -1, 2)
            t = int(table[0])
            for low in range(0, len(a), 1 << 16):
                p, q = a[low : low + (1 << 16)], b[low : low + (1 << 16)]
                meet = codes[p, : t + 1, :, None] == codes[q, : t + 1, None, :]
                meet[:, t] &= (codes[p, t, :, None] < bucket)
                link[p, q] = ~meet.any(axis=(1, 2, 3))
        link |= link.T
        links = link.astype(np.int64) @ copies
        has = links > 0
        return pa.RecordBatch.from_arrays([pa.array(v[has]) for v in (ids, local_roots(link, ids), links)], names=["vec", "root", "links"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows = None, []
        for batch in batches:
            for bucket, i, j, *row in zip(*(batch.column(k).to_pylist() for k in range(9)), strict=True):
                if (bucket, i, j) != key:
                    if len(rows) > 1:
                        yield flush(key, rows)
                    key, rows = (bucket, i, j), []
                rows.append(row)
        if len(rows) > 1:
            yield flush(key, rows)

    return run


@lru_cache(maxsize=16)
def meeting_chance(dim: int, hashes: int, threshold: float, pairs: int = 1500, tables: int = 4) -> float:
    """How often two vectors at the threshold meet in a table, a probe of each counted: measured on random pairs of that cosine."""
    rng = np.random.Generator(np.random.PCG64([dim, hashes]))
    a, b = rng.normal(size=(2, pairs, dim))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    if dim == 1:
        return 1.0
    b -= (a * b).sum(axis=1, keepdims=True) * a
    b = threshold * a + math.sqrt(max(0.0, 1 - threshold**2)) * b / np.linalg.norm(b, axis=1, keepdims=True)
    x, y = bucket_codes(a, tables, hashes, 2), bucket_codes(b, tables, hashes, 2)
    return float((x[:, :, :, None] == y[:, :, None, :]).any(axis=(2, 3)).mean())


def lsh_shape(rows: int, dim: int, threshold: float = 0.9, misses: float = 0.005) -> tuple[int, int]:
    """Tables and hashes a table for so many vectors: buckets stay small as rows grow, and of pairs at the threshold about
    `misses` meet in no table, fewer of closer ones.
    """
    wide = 2 << max(0, dim - 1).bit_length()
    hashes = max(1, round(math.log(max(rows, 2)) / math.log(max(wide, 2))))
    chance = min(0.999, max(0.001, meeting_chance(dim, hashes, threshold)))
    return math.ceil(math.log(misses) / math.log(1 - chance)), hashes


def embedding_links(vectors: DataFrame, threshold: float = 0.9, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id and kept for each row.

    Null, empty and zero vectors, and those with null or non-finite components, link with nothing and are kept. Vectors of
    different lengths don't link. Equal vectors form a class with one representative and always link. Rows that share an id
    are one node. A null id keeps its row; a vector that only rows with null ids have links with its copies alone.
    """
    spark = vectors.sparkSession
    parts = shuffle_partitions(spark)
    rows = vectors.select(F.col(id_col).cast("long").alias("vec"), F.col(vector_col).alias("e"))
    prints = materialise(rows.mapInArrow(_fingerprints, "vec long, k1 long, k2 long, v binary"))
    classes = materialise(prints.where("k1 is not null").groupBy("k1", "k2").agg(F.min("vec").alias("rep"), F.count("*").alias("copies"), F.max(F.length("v")).alias("bytes")))
    stats = classes.agg(F.count("*"), F.max("bytes")).first()
    tables, hashes = lsh_shape(stats[0], (stats[1] or 8) // 8, threshold)

    reps = prints.join(classes.select(F.col("rep").alias("vec"), "k1", "k2", "copies"), ["vec", "k1", "k2"]).dropDuplicates(["vec", "k1", "k2"])
    coded = materialise(reps.select("vec", "copies", "v").mapInArrow(_codes(tables, hashes), "vec long, copies long, v binary, codes array<long>"))
    entries = coded.select("vec", F.posexplode("codes").alias("place", "bucket"))
    sizes = entries.groupBy("bucket").agg(F.count("*").alias("members")).where("members > 1")
    entries = entries.join(sizes, "bucket").select("vec", "bucket", F.floor(F.col("place") / 2).cast("int").alias("table"), F.ceil(F.col("members") / BLOCK).cast("int").alias("blocks"))
    mine = entries.groupBy("vec").agg(F.collect_set(F.struct("bucket", "table", "blocks")).alias("mine"))
    dealt = coded.join(mine, "vec").select("vec", "copies", "v", "codes", F.explode("mine").alias("m")).select("*", "m.*").drop("m")
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("vec"), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("bucket", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "vec", "block", "copies", F.col("table").cast("long"), "v", "codes")
    found = materialise(dealt.repartition(parts, "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "vec").mapInArrow(_compare(threshold), "vec long, root long, links long"))

    labels = connected_components(found.select(F.col("vec").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("vec").agg(F.sum("links").alias("links"))
    known = labels.join(links, labels.node == links.vec).select(F.col("node").alias("rep"), "label", "links")
    whole = classes.join(known, "rep", "left").select("k1", "k2", F.coalesce("label", "rep").alias("component_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    return prints.select("vec", "k1", "k2").join(whole, ["k1", "k2"], "left").select(
        F.col("vec").alias("vec_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        F.coalesce("component_id", "vec").alias("component_id"),
        F.coalesce(F.col("vec") == F.coalesce("component_id", "vec"), F.lit(True)).alias("kept"),
    )
