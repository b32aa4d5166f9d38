"""Line dedup over passages of two or more lines, and single lines of many words.

Candidates are all pairs of neighbouring lines with text, so each line of a repeated passage of two or more lines is in a pair
that repeats, whatever stands around it; content-defined chunks missed passages that lie between two boundaries. A candidate
that occurs anywhere else is kept where it comes first and removed elsewhere, after its bytes were compared with those of the
first.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkbatch.llm.shared import materialise

#: Words from which a line alone is a passage.
LONG = 50


def chunks(text: str | None) -> Iterator[tuple[int, int, bytes]]:
    """(first line, lines, bytes) of the candidates; lines keep their line feeds.

    They are pairs of neighbouring lines with text, with the blank lines between them, and lines of LONG words or more alone.
    """
    lines = split_lines(text)
    last = None
    for k, line in enumerate(lines):
        words = line.split(None, LONG)
        if not words:
            continue
        if last is not None:
            yield last, k - last + 1, b"".join(lines[last : k + 1])
        if len(words) >= LONG:
            yield k, 1, line
        last = k


def split_lines(text: str | None) -> list[bytes]:
    """Lines with their line feeds; the last may have none. A null or empty text has no lines."""
    data = (text or "").encode("utf-8", "surrogatepass")
    lines = [x + b"\n" for x in data.split(b"\n")]
    lines[-1] = lines[-1][:-1]
    return lines if lines[-1] else lines[:-1]


def canonical(chunk: bytes) -> bytes:
    """A chunk at the end of a text counts like the same lines elsewhere."""
    return chunk if chunk.endswith(b"\n") else chunk + b"\n"


def _list_chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows: list[tuple] = []
        for doc, row, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            for first, n, data in chunks(text):
                key = xxhash.xxh3_128_intdigest(canonical(data))
                rows.append((doc, row, first, n, (key >> 64) - (1 << 63), (key & (1 << 64) - 1) - (1 << 63)))
        columns = list(zip(*rows, strict=True)) or [()] * 6
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc", "row", "first", "lines", "k1", "k2"])


def _fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows: list[tuple] = []
        for doc, row, text, wanted in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
            lines = split_lines(text)
            for w in wanted:
                rows.append((doc, row, w["first"], w["lines"], w["k1"], w["k2"], w["lead"], canonical(b"".join(lines[w["first"] : w["first"] + w["lines"]]))))
        columns = list(zip(*rows, strict=True)) or [()] * 8
        kinds = [pa.int64()] * 6 + [pa.bool_(), pa.binary()]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc", "row", "first", "lines", "k1", "k2", "lead", "data"])


def _remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n, removed, count, kept = [], [], [], []
        for text, gone in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            lines = split_lines(text)
            drop = {k for g in gone or () for k in range(g["first"], g["first"] + g["lines"])}
            n.append(len(lines))
            removed.append(len(drop))
            count.append(sum(k - 1 not in drop for k in drop))
            kept.append(None if text is None else b"".join(x for i, x in enumerate(lines) if i not in drop).decode("utf-8", "surrogatepass"))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(count, pa.int64()), pa.array(kept, pa.string())], names=["doc_id", "n_lines", "n_removed", "n_chunks", "text"])


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_lines, n_removed (lines), n_chunks (runs of lines removed) and the text that stays, for each row.

    First is the occurrence of the smallest id, then text hash, then line; so each line stays at least where it comes first.
    Null texts stay null, empty ones empty. Repeated rows can't be told apart and each keeps the first occurrence if that is
    theirs. A line of fewer than LONG words (parted by white space) is never removed alone, nor are blank lines. An occurrence
    that overlaps the first stays. Other columns are ignored.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    texts = texts.select("doc_id", "text", F.coalesce("doc_id", F.lit(-1)).alias("doc"), F.xxhash64("text").alias("row"))
    found = materialise(texts.select("doc", "row", "text").mapInArrow(_list_chunks, "doc long, row long, first long, lines long, k1 long, k2 long"))
    keys = ["k1", "k2"]
    lowest = found.groupBy(*keys).agg(F.count("*").alias("n"), F.min("doc").alias("d")).where("n > 1").select(*keys, "d")
    repeated = materialise(found.join(lowest, keys))
    # Of the chunks in the lowest document, the first by text hash and line; few rows, as a document is one task's at most.
    leads = repeated.where("doc = d").groupBy(*keys).agg(F.min("row").alias("lr"))
    lines = repeated.where("doc = d").join(leads, keys).where("row = lr").groupBy(*keys, "lr").agg(F.min("first").alias("lf"))
    home = (F.col("doc") == F.col("d")) & (F.col("row") == F.col("lr"))
    repeated = repeated.join(lines, keys).withColumn("lead", home & (F.col("first") == F.col("lf")))
    repeated = repeated.where(~home | F.col("lead") | (F.col("first") >= F.col("lf") + F.col("lines")))
    wanted = repeated.groupBy("doc", "row").agg(F.collect_set(F.struct("first", "lines", "k1", "k2", "lead")).alias("wanted"))
    fetched = materialise(texts.select("doc", "row", "text").join(wanted, ["doc", "row"]).mapInArrow(_fetch, "doc long, row long, first long, lines long, k1 long, k2 long, lead boolean, data binary"))
    first = fetched.where("lead").dropDuplicates(keys).select(*keys, F.col("data").alias("origin"))
    gone = fetched.where("not lead").join(first, keys).where(F.col("data") == F.col("origin"))
    gone = gone.groupBy("doc", "row").agg(F.collect_set(F.struct("first", "lines")).alias("gone"))
    return texts.join(gone, ["doc", "row"], "left").select("doc_id", "text", "gone").mapInArrow(_remove, "doc_id long, n_lines long, n_removed long, n_chunks long, text string")
