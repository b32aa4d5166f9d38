"""Mixing sources to target weights, with DataFrame operations alone.

Targets fill like water: every source takes its weight's share of all sizes, but no more than `most_epochs` times its own
size, and what that leaves over goes to the others by weight. Documents get hash-random keys; a key's first two hex digits
and its next two cut each source into ranges, so prefix sums run over three small levels instead of over a source at once. A
source then gives every document as many whole epochs as fit, and the rest in key order up to its exact budget, where the
last document is taken in part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.llm.shared import materialise

WORD = r"[^\x20\x09-\x0D]+"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most_epochs: int = 3) -> DataFrame:
    """sizes(source, source_size) to (source, source_size, target double, budget long).

    Weights repeat over the sources in code-point order, null last. The table has a row for each source.
    """
    by_name = W.orderBy(F.col("source").isNull(), "source")
    n = F.row_number().over(by_name)
    weight = F.element_at(F.array(*map(F.lit, weights)), ((n - 1) % len(weights) + 1).cast("int")).cast("long")
    caps = sizes.select("source", "source_size", n.alias("n"), weight.alias("w"), (F.col("source_size") * most_epochs).alias("cap"))
    # Sources reach their cap in the order of cap / weight; level is the share of a unit weight once all before are full.
    order = W.orderBy(F.col("cap") / F.col("w"), "n")
    everything = W.partitionBy()
    before = order.rowsBetween(W.unboundedPreceding, -1)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    weights_left = F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0))
    levels = caps.select("*", (left.cast("double") / weights_left).alias("level"))
    open_ = F.min(F.when(F.col("level") * F.col("w") <= F.col("cap"), F.struct(F.col("cap") / F.col("w"), "n", "level"))).over(everything)["level"]
    target = F.least(F.coalesce(open_ * F.col("w"), F.col("cap").cast("double")), F.col("cap").cast("double"))
    return levels.select("source", "source_size", target.alias("target")).withColumn("budget", F.floor(F.col("target") + 0.5).cast("long"))


def _shares(rows: DataFrame, weights: tuple[int, ...], most_epochs: int) -> DataFrame:
    """rows(..., source, size, key, tie) with source_size, target and taken."""
    rows = rows.select("*", F.substring("key", 1, 2).alias("r1"), F.substring("key", 3, 2).alias("r2"))
    cells = rows.groupBy("source", "r1", "r2").agg(F.sum("size").alias("cell"))
    ranges = cells.groupBy("source", "r1").agg(F.sum("cell").alias("range"))
    targets = source_targets(ranges.groupBy("source").agg(F.sum("range").alias("source_size")), weights, most_epochs)
    ranges = ranges.select("source", "r1", (F.sum("range").over(W.partitionBy("source").orderBy("r1")) - F.col("range")).alias("b1"))
    cells = cells.select("source", "r1", "r2", (F.sum("cell").over(W.partitionBy("source", "r1").orderBy("r2")) - F.col("cell")).alias("b2"))

    def same(a: DataFrame, b: DataFrame, *keys: str) -> DataFrame:
        """Join on the source, null equal to null, and other keys."""
        b = b.withColumnsRenamed({k: f"{k}_" for k in ("source", *keys)})
        on = a["source"].eqNullSafe(b["source_"])
        for k in keys:
            on = on & (a[k] == b[f"{k}_"])
        return a.join(b, on).drop("source_", *(f"{k}_" for k in keys))

    starts = same(same(cells, ranges, "r1"), targets).select("source", "r1", "r2", (F.col("b1") + F.col("b2")).alias("start"), "source_size", "target", "budget")
    inside = W.partitionBy("source", "r1", "r2").orderBy("key", "size", "tie").rowsBetween(W.unboundedPreceding, -1)
    placed = same(rows.withColumn("inside", F.coalesce(F.sum("size").over(inside), F.lit(0))), starts, "r1", "r2")
    size = F.greatest(F.col("source_size"), F.lit(1))
    epochs = F.floor(F.col("budget") / size)
    epochs = epochs - F.when(epochs * size > F.col("budget"), 1).otherwise(0)
    rest = F.col("budget") - epochs * size
    taken = epochs * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("start") - F.col("inside")))
    return placed.withColumn("taken", taken.cast("long"))


def _key(seed: int, id_: Column) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(id_.cast("string"), F.lit("null"))))


def mix_sources(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most_epochs: int = 3, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row for each input row: doc_id, source, size, source_size, target, taken (words the mix takes, repeats counted).

    A null text has size 0 and takes nothing; null sources are one source. Repeated rows are documents of their own. Keys
    hash the id, so reruns agree whatever the partitions; ties go by size, and rows of equal id and size are alike here. A mix
    of an empty table is empty. Other columns are ignored, whatever their names.
    """
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), _key(seed, F.col(id_col)).alias("key"), F.lit(0).alias("tie"))
    return _shares(rows, weights, most_epochs).select("doc_id", "source", "size", "source_size", "target", "taken")


def mixed_documents(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most_epochs: int = 3, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix as documents: each row as often as it is taken, with its own columns; a row taken in part keeps its first words.

    Documents without words take nothing and go. Every row has its own share, whether its id is null or repeated: rows are
    numbered in a table of their own, and join to their shares by that number. Rows of equal id and size are told apart by a
    hash of their text, so reruns agree. Columns of any name are kept.
    """
    numbered = materialise(docs.select(F.monotonically_increasing_id().alias("number"), F.struct(*docs.columns).alias("row")))
    at = lambda c: F.col("row").getField(c)
    rows = numbered.select("number", at(source_col).alias("source"), word_count(at(text_col)).alias("size"), _key(seed, at(id_col)).alias("key"), F.xxhash64(at(text_col)).alias("tie"))
    share = _shares(rows, weights, most_epochs).where("taken > 0").select("number", "size", "taken")
    taken = numbered.join(share, "number").withColumn("copy", F.explode(F.expr("sequence(0L, (taken - 1) div size)")))
    words = F.least(F.col("size"), F.col("taken") - F.col("copy") * F.col("size"))
    first = F.array_join(F.slice(F.regexp_extract_all(at(text_col), F.lit(f"({WORD})"), 1), 1, words.cast("int")), " ")
    text = F.when(words < F.col("size"), first).otherwise(at(text_col))
    new = {text_col: text}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(words < F.col("size"), F.char_length(first)).otherwise(at("n_chars")).cast(docs.schema["n_chars"].dataType)
    return taken.select(*(new.get(c, at(c)).alias(c) for c in docs.columns))
