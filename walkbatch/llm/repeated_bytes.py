"""Repeated byte strings by column-wise construction of a multi-document order with common prefixes.

A string of `length` bytes that starts in two places has the same lowest gram hash in both, so it is enough to look around
such anchors: positions whose hash is the lowest of some run of grams that one string spans. An anchor's hull is all that
strings around it can cover. Hulls that occur twice are removed whole. Where an anchor recurs in different hulls, their
starts are dealt into a few ranges, and hulls that share what all strings of a range have in common form a group. A group's
hulls are the documents of a collection: column by column from the right, one symbol of each is inserted, the order of all
suffixes and the common prefixes of neighbours are updated, and a suffix whose common prefix reaches `length` begins a
repeated string. Large groups are first divided into narrower ranges, down to single starts, whose strings are compared as
bytes; so no task gathers an unbounded group.

Whole hulls, and all that the strings of a range cover, count as equal where 128 bits of hashes agree: two of 64 bits, of the
anchor or range and of the hull. Groups by one 64-bit hash are only candidates.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkbatch.llm.shared import drop, materialise, mix64, release, shuffle_partitions

BASE = np.uint64(0x5851F42D4C957F2D)
INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))
PAD = 256


@dataclass(frozen=True)
class Shape:
    """length: bytes of a string; gram: bytes of an anchor. Starts lie up to length - gram before their anchor."""

    length: int = 400
    gram: int = 200
    ranges: int = 4

    @property
    def back(self) -> int:
        return self.length - self.gram

    def bounds(self) -> list[tuple[int, int]]:
        """First and last start of each range, counted from `back` before the anchor."""
        step = -(-(self.back + 1) // self.ranges)
        return [(x, min(self.back, x + step - 1)) for x in range(0, self.back + 1, step)]

    @property
    def width(self) -> int:
        return self.back + self.length


class Powers:
    """Powers of the base and of its inverse, as far as they were needed."""

    def __init__(self) -> None:
        self.up, self.down = np.ones(1, np.uint64), np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            self.up = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(2 * n, BASE))), dtype=np.uint64)
            self.down = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(2 * n, INVERSE))), dtype=np.uint64)
        return self.up[:n], self.down[:n]


def sliding(x: np.ndarray, w: int, best: np.ufunc) -> np.ndarray:
    """best over each run of w neighbours, by prefixes and suffixes of blocks of w."""
    n = len(x)
    pad = np.full(-n % w, np.iinfo(x.dtype).max if best is np.minimum else 0, x.dtype)
    blocks = np.concatenate((x, pad)).reshape(-1, w)
    head = best.accumulate(blocks, axis=1).ravel()
    tail = best.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return best(tail[: n - w + 1], head[w - 1 : n])


class Sums:
    """Prefix sums of a text that give the hash of any of its parts."""

    def __init__(self, b: np.ndarray, powers: Powers) -> None:
        up, self.down = powers.to(len(b) + 1)
        self.sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum((b.astype(np.uint64) + np.uint64(1)) * up[: len(b)], dtype=np.uint64)))

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.sums[end] - self.sums[start]) * self.down[start])


def anchors(b: np.ndarray, shape: Shape, powers: Powers) -> tuple[np.ndarray, ...]:
    """(gram hash, hull hash, place, bytes of the hull from it on) of each anchor of a text."""
    n, sums = len(b), Sums(b, powers)
    at = np.arange(n - shape.gram + 1)
    grams = sums.hash(at, at + shape.gram)
    runs = shape.back + 1
    low = sliding(grams, runs, np.minimum)
    reach = sliding(np.concatenate((np.zeros(runs - 1, np.uint64), low, np.zeros(runs - 1, np.uint64))), runs, np.maximum)
    at = np.flatnonzero(reach == grams)
    start, end = np.maximum(at - shape.back, 0), np.minimum(at + shape.length, n)
    hull = mix64(sums.hash(start, end) + (at - start).astype(np.uint64) * BASE + (end - at).astype(np.uint64))
    return grams[at].view(np.int64), hull.view(np.int64), at.astype(np.int32), (end - at).astype(np.int32)


def _find_anchors(shape: Shape):
    names = ["doc", "row", "anchor", "hull", "at", "after"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers = Powers()
        for batch in batches:
            docs, rows = (batch.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            found, which = [], []
            for i, text in enumerate(batch.column(2)):
                b = np.frombuffer(text.as_buffer(), np.uint8)
                if len(b) >= shape.length:
                    found.append(anchors(b, shape, powers))
                    which.append(i)
            if found:
                index = np.repeat(which, [len(f[0]) for f in found])
                columns = [np.concatenate([f[k] for f in found]) for k in range(4)]
                yield pa.RecordBatch.from_arrays([pa.array(docs[index]), pa.array(rows[index]), *map(pa.array, columns)], names=names)

    return run


def _cut_hulls(shape: Shape):
    """Rows (doc, row, text, wanted) to one row for each wanted hull: its bytes, and for each range of starts two hashes.

    `parts` are of what all strings of the range share, `fulls` of all that they cover; 0 where the hull has none of them.
    """
    names = ["doc", "row", "at", "after", "copies", "bytes", "parts", "fulls"]
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64())]

    def batch_of(out: list[list]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        powers = Powers()
        out: list[list] = [[] for _ in names]
        for batch in batches:
            wanted = batch.column(3)
            fields, offsets = wanted.flatten(), wanted.offsets.to_numpy() - wanted.offsets[0].as_py()
            anchor, at, after, copies = (fields.field(k).to_numpy() for k in range(4))
            for i, text in enumerate(batch.column(2)):
                doc, row = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
                data = text.as_buffer().to_pybytes()
                sums, w = Sums(np.frombuffer(data, np.uint8), powers), slice(offsets[i], offsets[i + 1])
                a, end = at[w].astype(np.int64), at[w] + after[w].astype(np.int64)
                start = np.maximum(a - shape.back, 0)
                parts, fulls = [], []
                for k, (x, y) in enumerate(shape.bounds()):
                    base = a - shape.back
                    has = (base + y >= start) & (base + x + shape.length <= end)
                    s, e = np.where(has, base + y, 0), np.where(has, base + x + shape.length, 0)
                    tag = anchor[w].astype(np.uint64) * BASE + np.uint64(k + 1)
                    parts.append(np.where(has, mix64(sums.hash(s, e) + tag) | np.uint64(1), np.uint64(0)))
                    s, e = np.where(has, np.maximum(base + x, start), 0), np.where(has, np.minimum(base + y + shape.length, end), 0)
                    tag = (a - s).astype(np.uint64) * BASE + (e - a).astype(np.uint64)
                    fulls.append(np.where(has, mix64(sums.hash(s, e) + tag), np.uint64(0)))
                cells = [np.column_stack(c).view(np.int64).tolist() for c in (parts, fulls)]
                values = ([doc] * len(a), [row] * len(a), at[w].tolist(), after[w].tolist(), copies[w].tolist(), [data[x:y] for x, y in zip(start.tolist(), end.tolist(), strict=True)], *cells)
                for column, v in zip(out, values, strict=True):
                    column.extend(v)
                if len(out[0]) >= 4096:
                    yield batch_of(out)
                    out = [[] for _ in names]
        yield batch_of(out)

    return run


def _rows(out: list[list], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if n == "bytes" else pa.int64()) for c, n in zip(out, names, strict=True)], names=names)


def _divide(shape: Shape, fan: int = 2):
    """Each hull once for every part of its range of starts that it has strings in, with the hash of what all those share.

    Of a single start only its string goes on.
    """
    names = ["part", "first", "last", "doc", "row", "at", "copies", "before", "after", "bytes"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[] for _ in names]
            for part, first, last, doc, row, at, copies, before, after, data in zip(*(batch.column(k).to_pylist() for k in range(10)), strict=True):
                step = -(-(last - first + 1) // fan)
                skip = shape.back - before
                for x in range(first, last + 1, step):
                    y = min(last, x + step - 1)
                    if y >= skip and x + shape.length <= skip + len(data):
                        core = data[max(0, y - skip) : x + shape.length - skip]
                        key = xxhash.xxh3_64_intdigest(core, seed=(part ^ x * 1000003 ^ y) & 0xFFFFFFFFFFFFFFFF) - (1 << 63)
                        for column, v in zip(out, (key, x, y, doc, row, at, copies, before, after, core if x == y else data), strict=True):
                            column.append(v)
            yield _rows(out, names)

    return run


def column_order(hulls: np.ndarray, group: np.ndarray, first: np.ndarray, last: np.ndarray, length: int) -> np.ndarray:
    """Which starts of each row of `hulls` begin a string of `length` that another row of its group has at that start too.

    Rows are bytes with PAD outside the text; groups are numbers in ascending order. Goes through the columns from the right,
    keeping the rows of each group ordered by their suffix from that column on, and the common prefix of neighbours.
    """
    n, width = hulls.shape
    low, high = int(first.min()), int(last.max())
    found = np.zeros((n, high - low + 1), bool)
    order, common, g = np.arange(n), np.zeros(n + 1, np.int32), group
    for j in range(min(width, high + length) - 1, low - 1, -1):
        symbol = hulls[order, j]
        rank = np.argsort(g * (PAD + 1) + symbol, kind="stable")
        symbol, after = symbol[rank], np.zeros(n + 1, np.int32)
        same = (symbol[1:] == symbol[:-1]) & (symbol[1:] != PAD) & (g[1:] == g[:-1])
        v = np.flatnonzero(same) + 1
        if len(v):
            a, b = rank[v - 1] + 1, rank[v] + 1
            least = np.minimum.reduceat(common, np.column_stack((a, b)).ravel())[::2]
            after[v] = least + 1
        order, common = order[rank], after
        if j <= high:
            long = common >= length
            found[order, j - low] = long[:n] | long[1:]
    starts = np.arange(low, high + 1)
    return found & (starts >= first[:, None]) & (starts <= last[:, None])


def _order(shape: Shape, rows_at_once: int = 4096):
    """Rows sorted by group; spans of text that repeated strings cover, for hulls that occur once."""

    def solve(rows: list[tuple]) -> pa.RecordBatch:
        hulls = np.full((len(rows), shape.width), PAD, np.int32)
        for i, r in enumerate(rows):
            skip = shape.back - r[7]
            hulls[i, skip : skip + len(r[9])] = np.frombuffer(r[9], np.uint8)
        keys = [r[:3] for r in rows]
        group = np.cumsum([0] + [a != b for a, b in zip(keys[1:], keys[:-1], strict=True)])
        found = column_order(hulls, group, np.array([r[1] for r in rows]), np.array([r[2] for r in rows]), shape.length)
        low = min(r[1] for r in rows)
        edge = np.diff(np.pad(found, ((0, 0), (1, 1))).astype(np.int8), axis=1)
        (i, a), (_, b) = np.nonzero(edge == 1), np.nonzero(edge == -1)
        keep = np.array([r[6] for r in rows])[i] == 1
        i, a, b = i[keep], a[keep], b[keep]
        base = np.array([r[5] for r in rows], np.int64)[i] - shape.back + low
        return pa.RecordBatch.from_arrays([pa.array(np.array([r[3] for r in rows], np.int64)[i]), pa.array(np.array([r[4] for r in rows], np.int64)[i]), pa.array(base + a), pa.array(base + b - 1 + shape.length)], names=["doc", "row", "start", "end"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for batch in batches:
            for row in zip(*(batch.column(k).to_pylist() for k in range(10)), strict=True):
                if len(rows) >= rows_at_once and row[:3] != rows[-1][:3]:
                    yield solve(rows)
                    rows = []
                rows.append(row)
        if rows:
            yield solve(rows)

    return run


def union_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        sizes, removed, counts, kept, spans_out = [], [], [], [], []
        for text, spans in zip(batch.column(1), batch.column(2).to_pylist(), strict=True):
            data = text.as_buffer().to_pybytes() if text.is_valid else b""
            spans = union_spans([(s["start"], s["end"]) for s in spans or ()])
            rest, at = [], 0
            for a, b in spans:
                rest.append(data[at:a])
                at = b
            rest.append(data[at:])
            sizes.append(len(data))
            counts.append(len(spans))
            removed.append(sum(b - a for a, b in spans))
            kept.append(b"".join(rest))
            spans_out.append([{"start": a, "end": b} for a, b in spans])
        span = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(removed, pa.int64()), pa.array(counts, pa.int64()), pa.array(spans_out, span), pa.array(kept, pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "spans", "kept"])


def remove_repeated_bytes(docs: DataFrame, shape: Shape = Shape(), bound: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, spans and kept (binary) for each row.

    Every byte is removed that a string of shape.length bytes covers which also starts anywhere else, in the same text or
    another; texts are judged as given. Null texts are empty and keep nothing; repeated rows are texts of their own, so all
    their strings repeat. Rows with a null id are handled like others. `bound` is the number of different hulls that one
    group may have before it is divided. Other columns are ignored.
    """
    spark = docs.sparkSession
    parts = shuffle_partitions(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    texts = texts.select("doc_id", "text", F.coalesce("doc_id", F.lit(-1)).alias("doc"), F.xxhash64("text").alias("row"))
    start = F.greatest(F.col("at") - shape.back, F.lit(0))

    found = materialise(texts.where(F.octet_length("text") >= shape.length).select("doc", "row", "text").mapInArrow(_find_anchors(shape), "doc long, row long, anchor long, hull long, at int, after int"))
    # What is counted is a table before it is joined, so a join may split the task of a key that many rows have.
    again = materialise(found.groupBy("anchor").agg(F.count("*").alias("total")).where("total > 1").select("anchor"))
    places = materialise(found.join(again, "anchor"))
    drop(found)
    hulls = materialise(places.groupBy("anchor", "hull").agg(F.count("*").alias("copies")))
    variants = materialise(hulls.groupBy("anchor").agg(F.count("*").alias("variants")))
    hulls = materialise(hulls.join(variants, "anchor"))
    placed = materialise(places.join(hulls, ["anchor", "hull"]))
    drop(places)
    spans = [placed.where("copies > 1").select("doc", "row", start.alias("start"), (F.col("at") + F.col("after")).alias("end"))]

    wanted = placed.where("variants > 1").dropDuplicates(["anchor", "hull"]).groupBy("doc", "row").agg(F.collect_list(F.struct("anchor", "at", "after", "copies")).alias("wanted"))
    # Repeated rows share doc and row, and every hull of theirs has copies; as partners of others they are as good twice.
    cut = texts.select("doc", "row", "text").join(wanted, ["doc", "row"]).mapInArrow(_cut_hulls(shape), "doc long, row long, at int, after int, copies long, bytes binary, parts array<long>, fulls array<long>")
    cut = materialise(cut)
    release(spark)
    edges = F.array(*(F.struct(F.lit(x).alias("first"), F.lit(y).alias("last")) for x, y in shape.bounds()))
    items = cut.select("doc", "row", "at", "after", "copies", F.inline(F.arrays_zip(F.col("parts").alias("part"), F.col("fulls").alias("full"), edges.alias("edge")))).where("part <> 0")
    items = items.select("doc", "row", "at", "after", "copies", "part", "full", F.col("edge.first").alias("first"), F.col("edge.last").alias("last"))
    classes = materialise(items.groupBy("part", "full").agg(F.count("*").alias("same"), F.max("copies").alias("most")))
    needed = F.max((F.col("same") == 1) & (F.col("most") == 1)).alias("needed")
    groups = materialise(classes.groupBy("part").agg(F.count("*").alias("members"), F.sum("same").alias("all"), needed).where(F.col("all") > 1))
    classes = materialise(classes.join(groups, "part"))
    items = materialise(items.join(classes, ["part", "full"]))
    release(spark)
    base = F.col("at") - shape.back
    reach = F.greatest(base + F.col("first"), start).alias("start"), F.least(base + F.col("last") + shape.length, F.col("at") + F.col("after")).alias("end")
    spans.append(items.where("same > 1 and copies = 1").select("doc", "row", *reach))

    # One hull of each class goes on; those that are not resolved yet have copies 1 there, their partners 2.
    open_ = items.where("members > 1 and needed").dropDuplicates(["part", "full"])
    open_ = open_.withColumn("copies", F.when((F.col("same") == 1) & (F.col("copies") == 1), 1).otherwise(2))
    open_ = open_.select("part", "first", "last", "doc", "row", "at", "copies", "members").join(cut.select("doc", "row", "at", "after", "bytes"), ["doc", "row", "at"])
    names = ["part", "first", "last", "doc", "row", "at", "copies", "before", "after"]
    open_ = materialise(open_.withColumn("before", F.least(F.col("at"), F.lit(shape.back))).select(*(F.col(n).cast("long").alias(n) for n in names), "bytes", "members"))
    drop(cut)
    item = ", ".join(f"{n} long" for n in names) + ", bytes binary"
    small, large = [open_.where(F.col("members") <= bound).drop("members")], open_.where(F.col("members") > bound).drop("members")
    while not large.isEmpty():
        split = materialise(large.mapInArrow(_divide(shape), item))
        single = split.where("first = last")
        twins = materialise(single.groupBy("part", "bytes").agg(F.count("*").alias("members")).where("members > 1").select("part", "bytes"))
        begin = F.col("at") - shape.back + F.col("first")
        spans.append(single.where("copies = 1").join(twins, ["part", "bytes"]).select("doc", "row", begin.alias("start"), (begin + shape.length).alias("end")))
        sizes = materialise(split.where("first < last").groupBy("part").agg(F.count("*").alias("members")).where("members > 1"))
        split = materialise(split.where("first < last").join(sizes, "part"))
        small.append(split.select(*open_.columns).where(F.col("members") <= bound).drop("members"))
        large = split.select(*open_.columns).where(F.col("members") > bound).drop("members")
    groups = small[0]
    for more in small[1:]:
        groups = groups.unionByName(more)
    order = groups.repartition(parts, "part", "first", "last").sortWithinPartitions("part", "first", "last", "doc", "row", "at")
    spans.append(order.mapInArrow(_order(shape), "doc long, row long, start long, end long"))
    everything = spans[0]
    for more in spans[1:]:
        everything = everything.unionByName(more)
    by_row = materialise(everything.groupBy("doc", "row").agg(F.collect_set(F.struct(F.col("start").cast("long").alias("start"), F.col("end").cast("long").alias("end"))).alias("spans")))
    release(spark)
    kept = texts.join(by_row, ["doc", "row"], "left").select("doc_id", "text", "spans")
    return kept.mapInArrow(_remove, "doc_id long, n_bytes long, n_removed long, n_spans long, spans array<struct<start:long,end:long>>, kept binary")
