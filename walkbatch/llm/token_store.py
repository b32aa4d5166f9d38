"""Token ids in a binary store with Elias-Fano document boundaries.

A store is a table of shards in ascending document order; a shard is one binary value, so any store that Spark can write to
holds it. Layout of a shard, little-endian:

    magic 8 bytes | id width 1 (2 or 4), 7 bytes zero | documents u64 | documents without an id u64 | ids u64
    | Elias-Fano sequence of boundaries (documents + 1 values, the first 0) | Elias-Fano sequence of document ids, less the first
    | first document id i64 | id array

An Elias-Fano sequence of n values up to u keeps the low bits of each value packed, and its high bits in unary: near
2 + log2(u / n) bits a value. A select structure is stored with it, the place of every 64th one bit, so an offset is found
without a table of 64-bit numbers. Documents without an id come first.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from walkbatch.llm.shared import new_scratch

MAGIC = b"WBTOKEF2"
SAMPLE = 64
SHARD_BYTES = 8 << 20


class EliasFano:
    """A non-decreasing sequence of non-negative integers: low bits, high bits, and places of one bits among the high ones."""

    def __init__(self, n: int, low_bits: int, low: bytes, high: bytes, samples: bytes) -> None:
        self.n, self.low_bits, self.low, self.high, self.samples = n, low_bits, low, high, samples

    @classmethod
    def encode(cls, values: np.ndarray) -> EliasFano:
        values = np.asarray(values, np.int64)
        n = len(values)
        if not n:
            return cls(0, 0, b"", b"", b"")
        low_bits = max(0, int((int(values[-1]) + 1) // n).bit_length() - 1)
        bits = ((values[:, None] >> np.arange(low_bits)) & 1).astype(np.uint8) if low_bits else np.empty((n, 0), np.uint8)
        high = np.zeros(n + int(values[-1] >> low_bits), np.uint8)
        ones = (values >> low_bits) + np.arange(n)
        high[ones] = 1
        return cls(n, low_bits, np.packbits(bits.ravel(), bitorder="little").tobytes(), np.packbits(high, bitorder="little").tobytes(), ones[::SAMPLE].astype("<u8").tobytes())

    def select(self, i: int) -> int:
        """The i-th value: from the sampled one bit below, on through the unary bits."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        (at,) = struct.unpack_from("<Q", self.samples, i // SAMPLE * 8)
        left = i % SAMPLE
        byte = at // 8
        word = int.from_bytes(self.high[byte : byte + 8], "little") >> (at % 8) << (at % 8)
        while (ones := word.bit_count()) <= left:
            left -= ones
            byte += 8
            word = int.from_bytes(self.high[byte : byte + 8], "little")
        for _ in range(left):
            word &= word - 1
        top = byte * 8 + (word & -word).bit_length() - 1 - i
        low, at = 0, i * self.low_bits
        if self.low_bits:
            first, last = at // 8, (at + self.low_bits + 7) // 8
            low = int.from_bytes(self.low[first:last], "little") >> (at % 8) & (1 << self.low_bits) - 1
        return top << self.low_bits | low

    def rank(self, value: int) -> int:
        """How many values are smaller: a search over select."""
        low, high = 0, self.n
        while low < high:
            mid = (low + high) // 2
            low, high = (mid + 1, high) if self.select(mid) < value else (low, mid)
        return low

    def to_bytes(self) -> bytes:
        return struct.pack("<QQQQ", self.n, self.low_bits, len(self.low), len(self.high)) + self.low + self.high + self.samples

    @classmethod
    def from_bytes(cls, data: memoryview, at: int) -> tuple[EliasFano, int]:
        n, low_bits, low, high = struct.unpack_from("<QQQQ", data, at)
        a = at + 32
        b, c = a + low, a + low + high
        end = c + -(-n // SAMPLE) * 8
        return cls(n, low_bits, bytes(data[a:b]), bytes(data[b:c]), bytes(data[c:end])), end


def write_shard(doc_ids: list[int | None], lengths: list[int], ids: bytes, width: int) -> bytes:
    """Documents in ascending order, null ids first; ids: their token ids, `width` bytes each."""
    bounds = np.concatenate((np.zeros(1, np.int64), np.cumsum(lengths, dtype=np.int64)))
    nulls = sum(x is None for x in doc_ids)
    known = np.array(doc_ids[nulls:], np.int64)
    first = int(known[0]) if len(known) else 0
    head = MAGIC + struct.pack("<B7xQQQ", width, len(doc_ids), nulls, int(bounds[-1]))
    return head + EliasFano.encode(bounds).to_bytes() + EliasFano.encode(known - first).to_bytes() + struct.pack("<q", first) + ids


class Shard:
    """A shard read back; documents are found through the select structures alone."""

    def __init__(self, data: bytes) -> None:
        view = memoryview(data)
        if bytes(view[:8]) != MAGIC:
            raise ValueError("not a token shard")
        self.width, self.documents, self.nulls, self.total = struct.unpack_from("<B7xQQQ", view, 8)
        self.bounds, at = EliasFano.from_bytes(view, 40)
        self.offsets, at = EliasFano.from_bytes(view, at)
        (self.first,) = struct.unpack_from("<q", view, at)
        self.ids = np.frombuffer(view, np.dtype(f"<u{self.width}"), self.total, at + 8)

    def doc_id(self, i: int) -> int | None:
        return self.first + self.offsets.select(i - self.nulls) if i >= self.nulls else None

    def document(self, i: int) -> np.ndarray:
        """Token ids of the i-th document."""
        return self.ids[self.bounds.select(i) : self.bounds.select(i + 1)]

    def find(self, doc_id: int) -> np.ndarray | None:
        """Token ids of the first document with this id."""
        i = self.nulls + (self.offsets.rank(doc_id - self.first) if doc_id >= self.first else 0)
        return self.document(i) if i < self.documents and self.doc_id(i) == doc_id else None


@lru_cache(maxsize=2)
def load_tokenizer(path: str):
    """Without threads of its own: tasks already use all cores, and idle threads of its pool spin."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


def splits_at_spaces(tokenizer) -> bool:
    """Is this a byte-level tokenizer as it comes: its own pattern, no prefix space, and nothing done to the text before or after?"""
    parts = json.loads(tokenizer.to_str())
    plain = {"type": "ByteLevel", "add_prefix_space": False, "use_regex": True}
    kind = parts.get("pre_tokenizer") or {}
    return {k: kind.get(k) for k in plain} == plain and not any(parts.get(k) for k in ("normalizer", "truncation", "padding"))


class Encoder:
    """Token ids of whole texts as bytes, with the ids of words remembered.

    Texts that hold an added token of the tokenizer go to the library whole, and so do all texts where the tokenizer isn't
    known to split at spaces. For the others: a byte-level pre-tokenizer always begins a token at a single space between two characters that aren't space, and ends one
    where letters end; what it does with the text on either side does not depend on the other. So texts are cut at such
    spaces and after the letters of a piece, and each distinct piece of a batch is looked up once. Arrow cuts and numbers the
    pieces; a mark takes the place of the space before marks of punctuation that had none, and a text that holds the mark goes
    to the library whole. Only words not known go there, many in one string: with their spaces they are cut apart in the same
    way, and a token that begins with a space begins a word.

    Words are remembered in two generations of up to about `bound`: where the newer one is full, it takes the older one's
    place, so words in use stay known.
    """

    BOUNDARY = re.compile(r"(?<=\S) (?=\S)")
    LETTERS = re.compile(r"([^\W\d_]+)([^\w\s].*)", re.DOTALL)
    #: A space at an end or beside white space, in the syntax of Arrow; BOUNDARY finds every space of other texts.
    UNEVEN = "^ | $| {0}|{0} ".format(r"[\x09-\x0D\x1C-\x20\x{85}\p{Z}]")
    #: What follows a Latin letter and ends a piece is cut off here, the tails of other pieces with LETTERS.
    MARK = "\0"
    TAIL = r"([A-Za-z\x{C0}-\x{D6}\x{D8}-\x{F6}\x{F8}-\x{24F}])([,.;:!?]+) ", r"\1 " + MARK + r"\2 "
    #: Longer pieces are not remembered.
    LONGEST = 64

    def __init__(self, path: str, width: int, bound: int = 1 << 18) -> None:
        self.tokenizer, self.dtype, self.bound = load_tokenizer(path), np.dtype(f"<u{width}"), bound
        size = self.tokenizer.get_vocab_size()
        self.begins = np.array([(self.tokenizer.id_to_token(i) or "").startswith("\u0120") for i in range(size)])
        self.pieces = splits_at_spaces(self.tokenizer)
        added = sorted(t.content for t in self.tokenizer.get_added_tokens_decoder().values())
        self.added = re.compile("|".join(map(re.escape, added))) if added else None
        self.plain: dict[str, bytes] = {}
        self.spaced: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, self.dtype) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _plain_ids(self, pieces: Iterable[str]) -> dict[str, bytes]:
        """Ids of distinct pieces without a space before them."""
        ids = {p: self.plain.get(p) for p in pieces}
        new = [p for p, x in ids.items() if x is None]
        ids.update(zip(new, (x.tobytes() for x in self._ids(new)), strict=True))
        self.plain.update((p, ids[p]) for p in new if len(p) <= self.LONGEST)
        return ids

    def _word_ids(self, words: list[str]) -> list[bytes]:
        """Ids of distinct words that aren't among the newer ones, each with a space before it."""
        ids = list(map(self.older.get, words))
        new = [i for i, x in enumerate(ids) if x is None]
        alone = [i for i in new if " " in words[i]]
        if alone:
            new = [i for i in new if " " not in words[i]]
        chunks = [new[i : i + 256] for i in range(0, len(new), 256)]
        for chunk, found in zip(chunks, self._ids([" " + " ".join([words[i] for i in c]) for c in chunks]), strict=True):
            at = np.flatnonzero(self.begins[found]).tolist()
            if len(at) != len(chunk):
                alone += chunk
                continue
            data, size = found.tobytes(), found.itemsize
            at = [x * size for x in at]
            for i, x, y in zip(chunk, at, [*at[1:], len(data)], strict=True):
                ids[i] = data[x:y]
        for i, x in zip(alone, self._ids([" " + words[i] for i in alone]), strict=True):
            ids[i] = x.tobytes()
        self.spaced.update(zip(words, ids, strict=True))
        for w in [w for w in words if len(w) > self.LONGEST]:
            del self.spaced[w]
        return ids

    def _spaced_ids(self, pieces: list[str]) -> list[bytes]:
        """Ids of distinct pieces, each with a space before it, or without one and its mark."""
        found = list(map(self.spaced.get, pieces))
        missing = [i for i, x in enumerate(found) if x is None]
        words = [i for i in missing if pieces[i].isalpha()]
        for i, x in zip(words, self._word_ids([pieces[i] for i in words]), strict=True):
            found[i] = x
        parts = {}
        for i in [i for i in missing if found[i] is None]:
            m = self.LETTERS.fullmatch(pieces[i])
            parts[i] = m.groups() if m else ("", pieces[i][1:]) if pieces[i].startswith(self.MARK) else (pieces[i], "")
        heads = {w: self.spaced.get(w) for w, _ in parts.values() if w}
        new = [w for w, x in heads.items() if x is None]
        heads.update(zip(new, self._word_ids(new), strict=True))
        heads[""] = b""
        tails = self._plain_ids({tail for _, tail in parts.values()})
        for i, (word, tail) in parts.items():
            found[i] = heads[word] + tails[tail]
        return found

    def _split(self, rows: pa.StringArray) -> pa.ListArray:
        return pc.split_pattern(pc.replace_substring_regex(rows, *self.TAIL), " ")

    def _cut(self, texts: list[str]) -> tuple[list[int], pa.ListArray]:
        """Pieces of texts that aren't empty, and the order in which the texts come."""
        rows = pa.array(texts, pa.string())
        uneven = pc.match_substring_regex(rows, self.UNEVEN)
        if not pc.any(uneven).as_py():
            return list(range(len(texts))), self._split(rows)
        even, odd = (np.flatnonzero(x.to_numpy(zero_copy_only=False)).tolist() for x in (pc.invert(uneven), uneven))
        cut = pa.array([self.BOUNDARY.split(texts[i]) for i in odd], pa.list_(pa.string()))
        return even + odd, pa.concat_arrays([self._split(rows.take(pa.array(even, pa.int64()))), cut])

    def _encode_cut(self, texts: list[str]) -> list[bytes]:
        order, cut = self._cut(texts)
        edges = cut.offsets.to_numpy() - cut.offsets[0].as_py()
        coded = cut.flatten().dictionary_encode()
        codes, pieces = coded.indices.to_numpy().copy(), coded.dictionary.to_numpy(zero_copy_only=False)
        first, plain = np.unique(codes[edges[:-1]], return_inverse=True)
        # The first piece of a text has no space before it.
        codes[edges[:-1]] = len(pieces) + plain
        used = np.flatnonzero(np.bincount(codes, minlength=len(pieces))[: len(pieces)])
        ids = np.full(len(pieces) + len(first), b"", object)
        ids[used] = self._spaced_ids(pieces[used].tolist())
        ids[len(pieces) :] = list(self._plain_ids(pieces[first].tolist()).values())
        joined = pa.array(ids, pa.large_binary()).take(pa.array(codes))
        _, at, data = joined.buffers()
        ends, view = np.frombuffer(at, np.int64)[joined.offset :][edges].tolist(), memoryview(data or b"")
        out = [b""] * len(texts)
        for i, x, y in zip(order, ends[:-1], ends[1:], strict=True):
            out[i] = bytes(view[x:y])
        return out

    def encode_batch(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text; null is empty. What is remembered is bounded between calls."""
        if len(self.spaced) > self.bound:
            self.older, self.spaced = self.spaced, {}
        if len(self.plain) > self.bound:
            self.plain.clear()
        whole = {i for i, t in enumerate(texts) if t and (not self.pieces or self.MARK in t or self.added and self.added.search(t))}
        rest = [i for i, t in enumerate(texts) if t and i not in whole]
        out = [b""] * len(texts)
        if whole:
            for i, x in zip(whole, self._ids([texts[i] for i in whole]), strict=True):
                out[i] = x.tobytes()
        if rest:
            for i, x in zip(rest, self._encode_cut([texts[i] for i in rest]), strict=True):
                out[i] = x
        return out


@lru_cache(maxsize=1)
def worker_encoder(path: str, width: int) -> Encoder:
    """One for all tasks of a Python worker, so words stay known."""
    return Encoder(path, width)


def _encode(path: str, end_id: int, width: int):
    """Sorted (doc_id, text) to shards (part, seq, n_docs, n_ids, data)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encoder, end = worker_encoder(path, width), np.array([end_id], f"<u{width}").tobytes()
        part, seq = TaskContext.get().partitionId(), 0
        docs, lengths, chunks, size = [], [], [], 0

        def flush() -> pa.RecordBatch:
            data = write_shard(docs, lengths, b"".join(chunks), width)
            row = {"part": [part], "seq": [seq], "n_docs": [len(docs)], "n_ids": [sum(lengths)], "data": [data]}
            return pa.RecordBatch.from_pydict(row, schema=pa.schema([("part", pa.int32()), ("seq", pa.int32()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("data", pa.binary())]))

        for batch in batches:
            # Some 8 MB of text at a time: the more there is, the fewer distinct pieces a word of it has.
            step = max(1, min(2048, len(batch) * SHARD_BYTES // max(batch.nbytes, 1)))
            for low in range(0, len(batch), step):
                part_of = batch.slice(low, step)
                for doc, ids in zip(part_of.column(0).to_pylist(), encoder.encode_batch(part_of.column(1).to_pylist()), strict=True):
                    docs.append(doc)
                    lengths.append(len(ids) // width + 1)
                    chunks.append(ids + end)
                    size += len(ids) + width
                    if size >= SHARD_BYTES:
                        yield flush()
                        seq += 1
                        docs, lengths, chunks, size = [], [], [], 0
        if docs:
            yield flush()

    return run


def write_token_store(docs: DataFrame, tokenizer: str, out: str, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> str:
    """Encode each whole text (null: empty), append end_id, and write shards in ascending id order to the folder `out`.

    Ids take two bytes where the vocabulary allows it, else four. Repeated ids stay, in order of their text; rows with a null
    id come first, and can be read but not looked up. An empty table gives a store without shards.
    """
    width = 2 if max(load_tokenizer(tokenizer).get_vocab_size(), end_id + 1) <= 1 << 16 else 4
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    dealt = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    dealt.mapInArrow(_encode(tokenizer, end_id, width), "part int, seq int, n_docs long, n_ids long, data binary").write.option("compression", "zstd").parquet(out)
    return out


def _decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for base, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            shard = Shard(data.as_py())
            ids = memoryview(shard.ids.astype("<u4")).cast("B")
            for low in range(0, shard.documents, 4096):
                at = range(low, min(shard.documents, low + 4096))
                bounds = [*map(shard.bounds.select, at), shard.bounds.select(at.stop)]
                crc = [zlib.crc32(ids[4 * a : 4 * b]) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
                columns = [shard.doc_id(i) for i in at], [base + a for a in bounds[:-1]], [b - a for a, b in zip(bounds[:-1], bounds[1:], strict=True)], crc
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def read_token_store(spark: SparkSession, path: str) -> DataFrame:
    """Per document doc_id, start (ids of all documents before it), n_tokens and ids_crc32 (of its ids as 32-bit integers).

    Global starts are prefix sums in two levels: over the parts, of which there are as many as tasks that wrote, and over the
    shards of a part.
    """
    from pyspark.sql import Window as W

    schema = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("seq", T.IntegerType()), T.StructField("n_docs", T.LongType()), T.StructField("n_ids", T.LongType()), T.StructField("data", T.BinaryType())])
    shards = spark.read.schema(schema).parquet(path)
    parts = shards.groupBy("part").agg(F.sum("n_ids").alias("n"))
    parts = parts.select("part", (F.sum("n").over(W.orderBy("part")) - F.col("n")).alias("before"))
    inner = shards.select("part", "seq", (F.sum("n_ids").over(W.partitionBy("part").orderBy("seq")) - F.col("n_ids")).alias("inside"))
    starts = inner.join(parts, "part").select("part", "seq", (F.col("before") + F.col("inside")).alias("base"))
    return shards.join(starts, ["part", "seq"]).select("base", "data").mapInArrow(_decode, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_output(docs: DataFrame, tokenizer: str, end_id: int = 2, out: str | None = None, **columns: str) -> DataFrame:
    """Write the store (to a folder of its own in the shared folder where `out` is None) and read it back."""
    path = write_token_store(docs, tokenizer, out or new_scratch(docs.sparkSession), end_id, **columns)
    return read_token_store(docs.sparkSession, path)
