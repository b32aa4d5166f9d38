"""N-gram Jaccard join by PartEnum signatures.

Equal sets form a class with one representative, and only representatives go on. Sets are cut into bands of similar size.
Within a band, Jaccard similarity bounds the symmetric difference by some k. The feature domain is dealt by hash into n1 parts
of three cells each; with more than k/2 parts, some part differs in one feature at most, and then two of its three cells agree
wholly. So each set signs every pair of cells, and any two sets that are similar enough share a signature. Sharing sets form
candidate groups (components of a graph of bucket stars), and large ones are split by the rare features of their members; within a
group all pairs are counted exactly, in blocks, and only one row for each set and block leaves the kernel.

Near copies share most of their signatures, and every task would link them anew. So sets that agree in a short sketch get one
label beforehand, signatures are signed by labels, and what the buckets link are different labels only. A label joins sets that
might not be similar, which makes a candidate group larger and nothing else.

A signature over two empty cells says little and would gather many sets. Part counts hold `spare` extra parts, so a set
with at most `spare` parts of that kind leaves their empty signatures out and still shares another one with every partner;
other sets keep them. No link is lost in any case.

Shingles that very many documents hold make unlike sets share signatures. Leaving a fixed list of them out of all sets that
are signed makes no symmetric difference larger, so bands and bounds stay right and no link is lost, whatever the list; it is
drawn from a bounded sample, and counts still use whole sets.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.llm.shared import M1, M2, M3, WordHashes, connected_components, drop, forest, local_roots, materialise, materialise_bucketed, mix64, release, shingle_set, shuffle_partitions, text_words


@dataclass(frozen=True)
class PartEnum:
    """Signature scheme for Jaccard >= num / den over sets of hashes.

    Two sets that are similar enough share signatures of at least `needed` parts: for more than one, parts are added and fewer
    empty signatures left out.
    """

    num: int
    den: int
    ratio: float = 1.3
    needed: int = 1

    def bands(self, most: int = 1 << 40) -> list[int]:
        """The largest size of each band; partners of a set are in its band or the next ones."""
        tops, low = [], 1
        while low <= most:
            top = max(int(low * self.ratio), (low - 1) * self.den // self.num, low)
            tops.append(top)
            low = top + 1
        return tops

    def signatures(self, s: np.ndarray, tops: list[int], common: np.ndarray | None = None) -> np.ndarray:
        """Of a whole set; `common` holds features, sorted, that are left out of what is signed."""
        n = len(s)
        if not n:
            return np.empty(0, np.uint64)
        if common is not None and len(common):
            at = np.minimum(np.searchsorted(common, s), len(common) - 1)
            s = s[common[at] != s]
        band = bisect_left(tops, n)
        out = [self._instance(s, band, tops[band])]
        if n * self.den // self.num > tops[band]:
            out.append(self._instance(s, band + 1, tops[band + 1]))
        return np.concatenate(out)

    def _instance(self, s: np.ndarray, band: int, top: int) -> np.ndarray:
        k = 2 * top * (self.den - self.num) // (self.den + self.num)
        tag = mix64(np.full(1, band + 1, np.uint64) * M1)
        if k == 0:
            return mix64(mix64(s).sum(keepdims=True, dtype=np.uint64) + tag + np.arange(self.needed, dtype=np.uint64))
        parts = k // 2 + 1
        spare = 3 + parts // 16 if self.needed == 1 else self.needed + 1 + parts // 4
        parts += spare
        v = mix64(s + tag)
        cell = (v % np.uint64(3 * parts)).astype(np.int64)
        order = np.argsort(cell, kind="stable")
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(mix64(v ^ M3)[order], dtype=np.uint64)))
        edges = np.searchsorted(cell[order], np.arange(3 * parts + 1))
        cells, counts = (sums[edges[1:]] - sums[edges[:-1]]).reshape(-1, 3), np.diff(edges).reshape(-1, 3)
        a, b = cells[:, [1, 0, 0]], cells[:, [2, 2, 1]]
        where = np.arange(3 * parts, dtype=np.uint64).reshape(-1, 3)
        sig = mix64(mix64(a * M1 + where) + b * M2 + tag)
        empty = counts[:, [1, 0, 0]] + counts[:, [2, 2, 1]] == 0
        if empty.any(axis=1).sum() <= spare + 1 - self.needed:
            return sig[~empty]
        return sig.ravel()


def _key(s: np.ndarray) -> tuple[int | None, int | None]:
    """128 bits that stand for a set, as two longs."""
    if not len(s):
        return None, None
    key = xxhash.xxh3_128_intdigest(s.tobytes())
    return (key >> 64) - (1 << 63), (key & (1 << 64) - 1) - (1 << 63)


#: Sketches of a set, the cells that each covers, and the size from which a set has sketches.
SKETCHES, CELLS, SKETCHED = 4, 4, 32


def sketches(s: np.ndarray) -> list[int]:
    """For each of SKETCHES groups of cells, the smallest hashes of a sorted set in those cells of the hash domain, as one number.

    Two sets of similarity J agree in one of them with a chance of about J ** CELLS.
    """
    if len(s) < SKETCHED:
        return []
    edges = np.arange(SKETCHES * CELLS, dtype=np.uint64) * np.uint64((1 << 64) // (SKETCHES * CELLS))
    at = np.searchsorted(s, edges)
    least = s[np.minimum(at, len(s) - 1)]
    group = np.arange(SKETCHES, dtype=np.uint64) * M2
    for cell in least.reshape(SKETCHES, CELLS).T:
        group = mix64(group * M1 + cell)
    return group.view(np.int64).tolist()


def _fingerprints(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            sets = [shingle_set(text_words(t), width, hashes) for t in batch.column(1).to_pylist()]
            keys = [_key(s) for s in sets]
            sizes = pa.array([len(s) for s in sets], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), sizes, *(pa.array([k[i] for k in keys], pa.int64()) for i in (0, 1)), pa.array([sketches(s) for s in sets], pa.list_(pa.int64()))], names=["doc", "n", "k1", "k2", "sketch"])

    return run


def common_shingles(rows: DataFrame, width: int, sample: int = 4000, least: int = 4, most: int = 200_000) -> np.ndarray:
    """Sorted hashes of at most `most` shingles that `least` different texts of a sample of about `sample` hold.

    rows(doc, text). The sample is chosen by a hash of the text, and copies count once; it bounds what is counted and collected.
    """
    total = rows.count()
    place = F.pmod(F.xxhash64("text"), F.lit(1 << 30)) / float(1 << 30)
    chosen = rows.where(place < sample / max(total, 1)).select("text").dropDuplicates()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            sets = [shingle_set(text_words(t), width, hashes) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.empty(0, np.uint64), *sets]).view(np.int64))], names=["shingle"])

    counts = chosen.mapInArrow(run, "shingle long").groupBy("shingle").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    found = counts.orderBy(F.desc("n"), "shingle").limit(most).toPandas()["shingle"].to_numpy(np.int64)
    return np.sort(found.view(np.uint64))


#: A bucket of more labels is joined by stars, a smaller one by counted pairs where pairs must share several signatures.
PAIRED = 12


def _sign(width: int, scheme: PartEnum, common: Broadcast | None = None, rows_at_once: int = 2048, turn: int = 0, turns: int = 1):
    """(sig, a, b) of rows (label, text): a signature's row has b null. Only signatures whose turn it is are made.

    Of the labels in one slice of rows that share a signature only the first goes on, the others become links (b) to it. Where
    pairs are counted that holds for signatures of more than PAIRED labels alone; the row that goes on for them has b = a, and
    its bucket is joined by stars wherever it is. All other rows go on as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, tops = WordHashes(), scheme.bands()
        for whole in batches:
            for low in range(0, len(whole), rows_at_once):  # what is sorted at once stays small
                batch = whole.slice(low, rows_at_once)
                ids = batch.column(0).to_numpy(zero_copy_only=False)
                sigs = [scheme.signatures(shingle_set(text_words(t), width, hashes), tops, common and common.value) for t in batch.column(1).to_pylist()]
                sigs = [x[x % np.uint64(turns) == turn] for x in sigs]
                sig, label = _distinct(np.concatenate(sigs), np.repeat(ids, [len(x) for x in sigs]))
                if scheme.needed > 1:
                    few = _bucket_size(sig) <= PAIRED
                    yield _rows(sig[few].view(np.int64), label[few])
                    sig, label = sig[~few], label[~few]
                sig, first, a, b = _stars(sig, label)
                yield _rows(sig.view(np.int64), first, first if scheme.needed > 1 else None)
                # A link needs no bucket: its own ends spread such rows over all tasks.
                yield _rows(a * 31 + b, a, b)

    return run


def _rows(sig: np.ndarray, a: np.ndarray, b: np.ndarray | None = None) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(sig), pa.array(a), pa.nulls(len(sig), pa.int64()) if b is None else pa.array(b)], names=["sig", "a", "b"])


def _distinct(sig: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs in the order of signature and label."""
    order = np.lexsort((label, sig))
    sig, label = sig[order], label[order]
    new = np.concatenate((np.ones(min(1, len(sig)), bool), (sig[1:] != sig[:-1]) | (label[1:] != label[:-1])))
    return sig[new], label[new]


def _bucket_size(sig: np.ndarray) -> np.ndarray:
    """For each of the sorted signatures, how often it occurs."""
    edges = np.flatnonzero(np.concatenate((np.ones(min(1, len(sig)), bool), sig[1:] != sig[:-1], np.ones(1, bool))))
    size = np.diff(edges)
    return np.repeat(size, size)


def _counted_pairs(sig: np.ndarray, label: np.ndarray, collapsed: np.ndarray) -> tuple[np.ndarray, ...]:
    """(a, b, n) of pairs in buckets of up to PAIRED labels without a collapsed signature, and (sig, label) of all other buckets."""
    sig, label = _distinct(sig, label)
    large = (_bucket_size(sig) > PAIRED) | np.isin(sig, collapsed)
    pairs = []
    for d in range(1, PAIRED):
        i = np.flatnonzero((sig[d:] == sig[:-d]) & ~large[d:])
        pairs.append(np.stack((label[i], label[i + d]), axis=1))
    found, n = np.unique(np.concatenate(pairs), axis=0, return_counts=True) if sum(map(len, pairs)) else (np.empty((0, 2), np.int64), np.empty(0, np.int64))
    return found[:, 0], found[:, 1], n, sig[large], label[large]


def _stars(sig: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The distinct signatures with the smallest label of each, and links (root, label) that join the others to it."""
    sig, label = _distinct(sig, label)
    new = np.concatenate((np.ones(min(1, len(sig)), bool), sig[1:] != sig[:-1]))
    head = label[new][np.cumsum(new) - 1]
    link = head != label
    return sig[new], label[new], *forest(head[link], label[link])


def _bucket_links(needed: int):
    """Links (a, b, n) of the buckets of one task: n signatures shared, `needed` where that is settled.

    A pair that shares two signatures in one task already is taken for a candidate; single ones are left to be summed.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sig, label, heads, a, b = ([np.empty(0, k)] for k in (np.uint64, np.int64, np.uint64, np.int64, np.int64))
        for batch in batches:
            keys, first, other = batch.column(0).to_numpy().view(np.uint64), batch.column(1).to_numpy(), batch.column(2)
            plain = other.is_null().to_numpy(zero_copy_only=False)
            other = other.fill_null(0).to_numpy(zero_copy_only=False)
            link, head = ~plain & (other != first), ~plain & (other == first)
            a.append(first[link])
            b.append(other[link])
            sig.append(keys[~link])
            label.append(first[~link])
            heads.append(keys[head])
        sig, label = np.concatenate(sig), np.concatenate(label)
        if needed > 1:
            x, y, n, sig, label = _counted_pairs(sig, label, np.concatenate(heads))
            once = n < 2
            yield pa.RecordBatch.from_arrays([pa.array(x[once]), pa.array(y[once]), pa.array(n[once])], names=["a", "b", "n"])
            a.append(x[~once])
            b.append(y[~once])
        _, _, x, y = _stars(sig, label)
        x, y = forest(np.concatenate([*a, x]), np.concatenate([*b, y]))
        yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), pa.array(np.full(len(x), needed))], names=["a", "b", "n"])

    return run


def sketch_labels(reps: DataFrame) -> DataFrame:
    """reps(doc, sketch) to (doc, label): the smallest document that has one of its sketches; itself where it has none."""
    entries = reps.select("doc", F.posexplode("sketch").alias("place", "value"))
    heads = materialise(entries.groupBy("place", "value").agg(F.min("doc").alias("head")))
    labels = entries.join(heads, ["place", "value"]).groupBy("doc").agg(F.min("head").alias("label"))
    return labels.unionAll(reps.where(F.size("sketch") == 0).select("doc", F.col("doc").alias("label"))).distinct()


def _sets(width: int):
    """The sets of chosen documents as bytes, for rows whose text has the key they were chosen by."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in batches:
            sets = [shingle_set(text_words(t), width, hashes) for t in batch.column(1).to_pylist()]
            same = [_key(s) == k for s, k in zip(sets, zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True), strict=True)]
            out = pa.RecordBatch.from_arrays([batch.column(0), *(batch.column(i) for i in (4, 5, 6)), pa.array([s.tobytes() for s in sets], pa.binary())], names=["doc", "gid", "members", "copies", "features"])
            yield out.filter(pa.array(same, pa.bool_()))

    return run


#: A group of more members is split again before all its pairs are compared.
WHOLE = 1024


def _features(width: int):
    """(doc, gid, n, feature) of the sets of chosen documents, for rows whose text has the key they were chosen by."""
    read = _sets(width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in read(batches):
            sets = [np.frombuffer(x, np.int64) for x in batch.column(4).to_pylist()]
            size = np.array([len(x) for x in sets], np.int64)
            doc, gid = (np.repeat(batch.column(i).to_numpy(zero_copy_only=False), size) for i in (0, 1))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (doc, gid, np.repeat(size, size), np.concatenate([np.empty(0, np.int64), *sets]))], names=["doc", "gid", "n", "feature"])

    return run


def split_groups(rows: DataFrame, members: DataFrame, width: int, num: int, den: int) -> DataFrame:
    """(doc, part) of members(doc, copies, k1, k2, gid): documents of a group that can be linked have one part.

    Candidate groups are chains of shared signatures, so a large one mostly holds texts that are unlike. Features of a group
    are put in order, those that few of its members hold first. Of two sets that are similar enough, each holds the first
    shared feature among its first n - ceil(n * num / den) + 1 ones; features of one member alone are never shared.
    """
    chosen = rows.join(members, "doc").select("doc", "text", "k1", "k2", "gid", F.lit(0).cast("long").alias("members"), "copies")
    held = materialise(chosen.mapInArrow(_features(width), "doc long, gid long, n long, feature long"))
    often = held.groupBy("gid", "feature").agg(F.count("*").alias("often")).where("often > 1")
    of_doc = W.partitionBy("doc")
    # Rows that share an id and a text repeat features, so ranks are dense.
    at = held.join(often, ["gid", "feature"]).withColumn("rank", F.dense_rank().over(of_doc.orderBy("often", "feature")))
    alone = F.col("n") - F.max("rank").over(of_doc)
    first = F.col("n") - F.expr(f"(n * {num} + {den - 1}) div {den}") + 1
    at = materialise(at.withColumn("alone", alone).where(F.col("rank") <= first - F.col("alone")).select("doc", "gid", "feature").distinct())
    drop(held)
    heads = at.groupBy("gid", "feature").agg(F.min("doc").alias("head"))
    parts = connected_components(at.join(heads, ["gid", "feature"]).select(F.col("head").alias("a"), F.col("doc").alias("b")))
    return members.join(parts.select(F.col("node").alias("doc"), "label"), "doc", "left").select("doc", F.coalesce("label", "doc").alias("part"))


def linked_pairs(sets: list[np.ndarray], num: int, den: int) -> np.ndarray:
    """Boolean matrix: which sets have den * intersection >= num * union."""
    m, size = len(sets), np.array([len(x) for x in sets], np.int64)
    owner = np.repeat(np.arange(m), size)
    feature, inverse, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = count > 1
    number = np.cumsum(shared) - 1
    keep = shared[inverse]
    owner, column = owner[keep], number[inverse[keep]]
    inter, step = np.zeros((m, m), np.float32), max(1024, (1 << 24) // max(m, 1))
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for low in range(0, int(shared.sum()), step):
        i, j = np.searchsorted(column, (low, low + step))
        grid = np.zeros((m, step if low + step <= shared.sum() else int(shared.sum()) - low), np.float32)
        grid[owner[i:j], column[i:j] - low] = 1
        inter += grid @ grid.T
    inter = inter.astype(np.int64)
    out = den * inter >= num * (size[:, None] + size[None, :] - inter)
    np.fill_diagonal(out, False)
    return out


def _verify(num: int, den: int):
    """Rows sorted by block pair; one row for each set that has a link in it."""

    def flush(key, rows):
        gid, i, j = key
        ids, block, copies = (np.array([r[k] for r in rows], np.int64) for k in (0, 1, 2))
        link = linked_pairs([np.frombuffer(r[3], np.uint64) for r in rows], num, den)
        if i != j:
            link &= block[:, None] != block[None, :]
        links = link.astype(np.int64) @ copies
        has = links > 0
        root = local_roots(link, ids)
        return pa.RecordBatch.from_arrays([pa.array(x[has]) for x in (ids, root, links)], names=["doc", "root", "links"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows = None, []
        for batch in batches:
            cols = [batch.column(k).to_pylist() for k in range(7)]
            for gid, i, j, doc, block, copies, features in zip(*cols, strict=True):
                if (gid, i, j) != key:
                    if len(rows) > 1:
                        yield flush(key, rows)
                    key, rows = (gid, i, j), []
                if not rows or rows[-1] != (doc, block, copies, features):  # a repeated row
                    rows.append((doc, block, copies, features))
        if len(rows) > 1:
            yield flush(key, rows)

    return run


def jaccard_join(docs: DataFrame, width: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text", sample: int = 0, block: int = 64) -> DataFrame:
    """Link documents whose word-shingle sets have den * intersection >= num * union.

    One row for each input row: doc_id, n_shingles, component_id (smallest doc_id that links reach, itself included),
    n_links (other rows linked directly, copies counted). Null or wordless texts have no shingles, link with nothing and are
    their own component. Rows that share an id are one node and each copy of a text counts as a row; a null doc_id keeps its row, and is never a component_id
    where another id is in the component. Other columns are ignored. With sample > 0, for lower
    thresholds, common shingles are found in about so many texts and not signed, and candidates must share several
    signatures; groups are compared in blocks of `block` sets or more. Neither changes the result.
    """
    spark = docs.sparkSession
    parts = shuffle_partitions(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text"))
    prints = materialise(rows.mapInArrow(_fingerprints(width), "doc long, n long, k1 long, k2 long, sketch array<long>"))
    classes = materialise(prints.where("n > 0").groupBy("k1", "k2").agg(F.min("doc").alias("rep"), F.count("*").alias("copies"), F.first("sketch").alias("sketch")))
    reps = classes.where("rep is not null").select(F.col("rep").alias("doc"), "copies", "k1", "k2", "sketch")
    labels = materialise(sketch_labels(reps.select("doc", "sketch")))

    common = spark.sparkContext.broadcast(common_shingles(rows, width, sample)) if sample else None
    needed = 3 if sample else 1
    # Where sets sign much, signatures go through the shuffle in turns, so it holds a part of them at a time.
    turns = 3 if sample else 1
    # Otherwise texts go through it once, for signing and comparing.
    texts = rows if turns > 1 else materialise_bucketed(rows.where("doc is not null"), "doc")
    signed = texts.join(labels, "doc").select("label", "text")
    if turns > 1:
        signed = materialise(signed)
    stars = None
    for turn in range(turns):
        release(spark)
        signs = signed.mapInArrow(_sign(width, PartEnum(num, den, needed=needed), common, turn=turn, turns=turns), "sig long, a long, b long")
        more = materialise(signs.repartition(parts, "sig").mapInArrow(_bucket_links(needed), "a long, b long, n long"))
        stars = more if stars is None else stars.unionByName(more)
    release(spark)
    if turns > 1:
        drop(signed)
    if needed > 1:
        stars = stars.groupBy("a", "b").agg(F.sum("n").alias("n")).where(F.col("n") >= needed)
    groups = labels.join(connected_components(stars).select(F.col("node").alias("label"), F.col("label").alias("gid")), "label", "left").select("doc", F.coalesce("gid", "label").alias("gid"))
    members = materialise(reps.select("doc", "copies", "k1", "k2").join(groups, "doc"))
    sizes = materialise(members.groupBy("gid").agg(F.count("*").alias("members")).where("members > 1"))
    large = sizes.where(F.col("members") > WHOLE).select("gid")
    if not large.isEmpty():
        finer = split_groups(texts, members.join(large, "gid"), width, num, den)
        members = materialise(members.join(finer, "doc", "left").select("doc", "copies", "k1", "k2", F.coalesce("part", "gid").alias("gid")))
        sizes = materialise(members.groupBy("gid").agg(F.count("*").alias("members")).where("members > 1"))
    members = members.join(sizes, "gid").select("doc", "k1", "k2", "gid", "members", "copies")
    sets = texts.join(members, "doc").select("doc", "text", "k1", "k2", "gid", "members", "copies")
    sets = sets.mapInArrow(_sets(width), "doc long, gid long, members long, copies long, features binary")
    blocks = F.ceil(F.col("members") / F.greatest(F.lit(block), F.least(F.lit(1024), F.ceil(F.col("members") / 28)))).cast("int")
    sets = sets.withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("doc"), F.col("blocks")).cast("int"))
    dealt = sets.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select("gid", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "doc", "block", "copies", "features")
    found = dealt.repartition(parts, "gid", "i", "j").sortWithinPartitions("gid", "i", "j", "doc").mapInArrow(_verify(num, den), "doc long, root long, links long")
    found = materialise(found)
    if turns == 1:
        drop(texts)
    labels = connected_components(found.select(F.col("doc").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("doc").agg(F.sum("links").alias("links"))
    known = labels.join(links, labels.node == links.doc).select(F.col("node").alias("rep"), "label", "links")
    whole = classes.join(known, "rep", "left").select("k1", "k2", F.coalesce("label", "rep").alias("component_id"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"))
    return prints.join(whole, ["k1", "k2"], "left").select(
        F.col("doc").alias("doc_id"),
        F.col("n").alias("n_shingles"),
        F.coalesce("component_id", "doc").alias("component_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
    )


def keep_one_of_each(docs: DataFrame, width: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose id is the smallest of their component, with all their columns; rows with a null id stay."""
    found = jaccard_join(docs, width, num, den, id_col, text_col, sample=4000, block=256)
    gone = found.where("component_id <> doc_id").select(F.col("doc_id").alias("copy_of_another")).distinct()
    return docs.join(gone, docs[id_col] == gone["copy_of_another"], "left_anti")
