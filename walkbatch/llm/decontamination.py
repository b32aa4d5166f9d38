"""Benchmark decontamination by SimHash of item-sized windows, with DataFrame operations alone.

A window has as many words as the benchmark item it may hold. Its fingerprint is the weighted SimHash of its word shingles;
fingerprints are looked up by multi-index Hamming blocks: 64 bits are cut into blocks, and two fingerprints within the radius
agree in some block up to `radius // blocks` bits, so each item is listed under every value that near each of its blocks.
Candidates are then verified by the exact weighted Jaccard similarity of their shingles (weights are counts).

A window without any shingle of the benchmark has similarity 0 with all items, and one that starts before its first such
shingle is no more similar than the one that starts there. So windows start at shingles of the benchmark alone, and only those
with enough of them to reach the threshold are fingerprinted. Neither step loses a pair.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.llm.shared import ascii_lower, materialise

BITS, BLOCKS = 64, 8

#: Shingles of a benchmark that are broadcast at most, some 100 MB; a larger benchmark takes several passes.
BROADCAST_SHINGLES = 2_000_000


def words(text: Column) -> Column:
    """Lower-cased words; none for null."""
    return F.filter(F.split(ascii_lower(F.coalesce(text, F.lit(""))), r"[\x20\x09-\x0D]+"), lambda w: w != "")


def shingles(w: Column, width: int) -> Column:
    """Hashes of the word shingles, in order, repeats included; of the whole sequence where it is shorter than one."""
    n = F.size(w)
    each = F.transform(F.sequence(F.lit(1), n - width + 1), lambda i: F.xxhash64(*(F.get(w, i + (k - 1)) for k in range(width))))
    return F.when(n >= width, each).when(n > 0, F.array(F.xxhash64(F.array_join(w, " "), n))).otherwise(F.array().cast("array<bigint>"))


def shingled(rows: DataFrame, width: int, *keep: str) -> DataFrame:
    """rows(..., text) to (..., row, n, all): a hash of the words, their number, and the shingles; none for wordless texts.

    The generator evaluates the words once; as a plain projection they would be inlined into the lambda over them.
    """
    once = F.transform(F.array(words(F.col("text"))), lambda w: F.struct(F.xxhash64(w).alias("row"), F.size(w).alias("n"), shingles(w, width).alias("all")))
    return rows.select(*keep, F.inline(once)).where("n > 0")


def simhash(hashes: Column, slices: int) -> Column:
    """Majority of each bit over less than 2^slices hashes.

    Counters are bit-sliced: slice i holds bit i of the counts of all 64 bits, so adding a hash is a ripple of ANDs and XORs,
    and the comparison with half the number works on slices too.
    """

    def add(state: Column, h: Column) -> Column:
        carry, out = h, []
        for i in range(slices):
            s = state[f"s{i}"]
            out.append(s.bitwiseXOR(carry).alias(f"s{i}"))
            carry = s.bitwiseAND(carry)
        return F.struct(*out)

    zero = F.struct(*(F.lit(0).cast("long").alias(f"s{i}") for i in range(slices)))

    def majority(state: Column) -> Column:
        half = F.shiftright(F.size(hashes), 1).cast("long")
        above, equal = F.lit(0).cast("long"), F.lit(-1).cast("long")
        for i in reversed(range(slices)):
            bit = -F.shiftright(half, i).bitwiseAND(F.lit(1).cast("long"))
            s = state[f"s{i}"]
            above = above.bitwiseOR(equal.bitwiseAND(s).bitwiseAND(F.bitwise_not(bit)))
            equal = equal.bitwiseAND(F.bitwise_not(s.bitwiseXOR(bit)))
        return above

    return F.aggregate(hashes, zero, add, majority)


def block(fingerprint: Column, i: int) -> Column:
    return F.shiftrightunsigned(fingerprint, i * (BITS // BLOCKS)).bitwiseAND(F.lit((1 << BITS // BLOCKS) - 1).cast("long"))


def near_masks(radius: int) -> list[int]:
    """All masks of at most `radius` of a block's bits."""
    size = BITS // BLOCKS
    return [sum(1 << i for i in bits) for r in range(min(radius, size) + 1) for bits in combinations(range(size), r)]


def overlap(a: Column, b: Column) -> Column:
    """Sum of the smaller counts of each hash in two arrays: equal ranks of equal hashes, counted once each."""
    count = lambda arr, x: F.size(F.filter(arr, lambda y: y == x))
    return F.aggregate(F.array_intersect(a, b), F.lit(0), lambda s, x: s + F.least(count(a, x), count(b, x)))


def find_contamination(docs: DataFrame, items: DataFrame, width: int = 5, num: int = 80, den: int = 100, radius: int = 23, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """One row for each document and item with a window of similarity num / den or more.

    Columns: doc_id, item_id, windows (how many), start (first word of the best, the earliest of equals), similarity. Null and
    wordless texts and items match nothing. Documents shorter than an item are compared whole. Rows that share an id are one
    document, or one item. Other columns are ignored.
    """
    item = shingled(items.select(F.col(item_col).alias("item_id"), F.col(item_text_col).alias("text")), width, "item_id")
    item = materialise(item.select("item_id", F.col("n").alias("length"), F.col("all").alias("target")))
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    total, longest = item.agg(F.sum(F.size("target")), F.max(F.size("target"))).first()
    passes, longest = max(1, -(-(total or 0) // BROADCAST_SHINGLES)), longest or 1
    found = None
    for k in range(passes):
        part = item if passes == 1 else item.where(F.pmod(F.xxhash64("item_id"), F.lit(passes)) == k)
        more = _find(texts, part, width, num, den, radius, longest)
        found = more if found is None else found.unionByName(more)
    return found


def hits_around(count: Column, longest: int) -> Column:
    """No fewer than the hits of a window of `count` shingles that begins at a hit, or ends with the text and holds it.

    Exact up to 128 shingles; beyond that, the hits of a frame of the next power of 2. Frames are as many as that of the longest.
    """
    ahead = W.partitionBy("doc_id", "row", "length").orderBy("at")
    near = F.concat(*(F.collect_list("at").over(ahead.rangeBetween(*frame)) for frame in ((-127, -1), (0, 127))))
    out = F.size(F.filter(near, lambda x: (x >= F.col("start")) & (x < F.col("start") + count)))
    reach = 128
    while reach < longest:
        frame = F.count("*").over(ahead.rangeBetween(-2 * reach, 2 * reach))
        out = F.when(count > reach, frame).otherwise(out)
        reach *= 2
    return out


def _find(texts: DataFrame, item: DataFrame, width: int, num: int, den: int, radius: int, longest: int) -> DataFrame:
    """The search for items whose shingles may be broadcast: one pass over the texts, which are never shuffled."""
    slices = longest.bit_length()
    lengths = F.broadcast(item.select(F.explode(F.array_distinct("target")).alias("h"), "length").groupBy("h").agg(F.collect_set("length").alias("lengths")))
    # The shingles of a whole text stay a reference within the fused stage; only the windows of hits are written.
    hits = shingled(texts, width, "doc_id").select("doc_id", "row", "n", "all", F.posexplode("all").alias("at", "h")).join(lengths, "h")
    hits = hits.select("doc_id", "row", "n", "at", "all", F.explode("lengths").alias("length"))
    size = F.least("length", "n")
    count = F.greatest(size - (width - 1), F.lit(1))
    item_count = F.greatest(F.col("length") - (width - 1), F.lit(1))
    hits = hits.select("doc_id", "row", "at", "length", "all", count.alias("count"), item_count.alias("item_count"), F.least(F.col("at"), F.col("n") - size).alias("start"))
    hits = materialise(hits.select("doc_id", "row", "at", "length", "count", "item_count", "start", F.slice("all", F.col("start") + 1, F.col("count")).alias("window")))

    # A window must share den * common >= num * (count + item_count - common) of its shingles.
    hits = hits.withColumn("inside", hits_around(F.col("count"), longest))
    enough = (den + num) * F.col("inside") >= num * (F.col("count") + F.col("item_count"))
    window = hits.where(enough).dropDuplicates(["doc_id", "row", "length", "start"])
    window = materialise(window.select("doc_id", "length", "start", "window", simhash(F.col("window"), slices).alias("f")))

    marked = item.select("item_id", "length", "target", simhash(F.col("target"), slices).alias("g"))
    masks = F.array(*(F.lit(m).cast("long") for m in near_masks(radius // BLOCKS)))
    near = lambda i: F.transform(masks, lambda m: F.struct(F.lit(i).alias("b"), block(F.col("g"), i).bitwiseXOR(m).alias("v")))
    listed = F.flatten(F.array(*map(near, range(BLOCKS))))
    index = marked.select("item_id", "length", "g", F.explode(listed).alias("k")).select("item_id", "length", "g", "k.b", "k.v")
    probe = window.select("doc_id", "length", "start", "f", F.explode(F.array(*(F.struct(F.lit(i).alias("b"), block(F.col("f"), i).alias("v")) for i in range(BLOCKS)))).alias("k")).select("doc_id", "length", "start", "f", "k.b", "k.v")
    pairs = probe.join(index, ["length", "b", "v"]).where(F.bit_count(F.col("f").bitwiseXOR(F.col("g"))) <= radius)
    pairs = pairs.select("doc_id", "length", "start", "item_id").distinct()

    exact = pairs.join(window.select(F.col("doc_id").alias("d"), F.col("length").alias("l"), F.col("start").alias("s"), "window"), F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("length") == F.col("l")) & (F.col("start") == F.col("s")))
    exact = exact.join(item.select(F.col("item_id").alias("i"), F.col("length").alias("il"), "target"), F.col("item_id").eqNullSafe(F.col("i")) & (F.col("length") == F.col("il")))
    common = overlap(F.col("window"), F.col("target"))
    exact = exact.select("doc_id", "item_id", "start", common.alias("common"), (F.size("window") + F.size("target") - common).alias("union")).where(den * F.col("common") >= num * F.col("union"))
    best = F.max_by(F.struct("start", "common", "union"), F.struct(F.col("common") / F.col("union"), -F.col("start")))
    out = exact.groupBy("doc_id", "item_id").agg(F.countDistinct("start").alias("windows"), best.alias("best"))
    return out.select("doc_id", "item_id", F.col("windows").cast("long").alias("windows"), F.col("best.start").cast("long").alias("start"), (F.col("best.common") / F.col("best.union")).cast("double").alias("similarity"))


def decontaminate(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options: object) -> DataFrame:
    """The documents without those that hold a benchmark item; all columns stay.

    Each row is judged by its own text: rows that share an id, and rows with a null id, go or stay one by one.
    """
    mark = F.xxhash64(text_col)
    keyed = docs.select(F.struct(F.col(id_col).alias("id"), mark.alias("mark")).alias("doc_id"), F.col(text_col).alias("text"))
    found = find_contamination(keyed, items, **options).select("doc_id.*").distinct()
    return docs.join(found, docs[id_col].eqNullSafe(found["id"]) & (F.xxhash64(docs[text_col]) == found["mark"]), "left_anti")
