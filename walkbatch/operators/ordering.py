"""Vertices in descending order of degree, buckets and groups of them, and arcs between the new numbers."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.sources.graphs import arcs, arcs_sql
from walkbatch.sources.tables import cut, cut_bucketed

#: Shares of the vertices that end the first, second and third degree bucket.
CUTS = (0.01, 0.05, 0.25)


@dataclass
class OrderedGraph:
    """vertices(vid, key, deg), vid 0 of the highest degree; edges(src, dst, weight); slots(src, slot, dst, dst_deg, weight, low).

    slots lie in buckets of (src, slot). made holds what was derived from the graph once, like blocks of its arcs.
    """

    vertices: DataFrame
    edges: DataFrame
    slots: DataFrame
    n_vertices: int
    n_edges: int
    made: dict = field(default_factory=dict)


def degrees(edges: DataFrame, source: str = "a") -> DataFrame:
    return edges.groupBy(F.col(source).alias("key")).agg(F.count("*").alias("deg"))


def number_vertices(vertices: DataFrame) -> DataFrame:
    """vertices(key, deg) to (vid, key, deg): a range sort over all partitions, then offsets of partitions.

    The sort is written once, so both uses of it agree; only one count for each partition meets in one place. Vertices with
    no arc of their own have degree 0 and are left out beforehand, unless arcs lead to them.
    """
    ordered = vertices.repartitionByRange(F.desc("deg"), F.asc("key")).sortWithinPartitions(F.desc("deg"), F.asc("key"))
    ordered = cut(ordered.withColumn("at", F.monotonically_increasing_id()))
    part = F.shiftright("at", 33)
    sizes = ordered.groupBy(part.alias("part")).agg(F.count("*").alias("n"))
    before = sizes.select(F.col("part").alias("p"), (F.sum("n").over(W.orderBy("part")) - F.col("n")).alias("before"))
    return ordered.join(F.broadcast(before), part == F.col("p")).select((F.col("before") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).alias("vid"), "key", "deg")


def counting_order(vertices: DataFrame) -> DataFrame:
    """The same numbers by counting: a histogram of degrees, its running sum, and ranks within a degree.

    Ranks within a degree are split by ranges of the key's hash order on disk only through `number_vertices`; here each
    degree is one window, which suits degree counts that are small. The histogram has a row for each distinct degree.
    """
    histogram = vertices.groupBy("deg").agg(F.count("*").alias("n"))
    start = histogram.select(F.col("deg").alias("d"), (F.sum("n").over(W.orderBy(F.desc("deg"))) - F.col("n")).alias("before"))
    rank = F.row_number().over(W.partitionBy("deg").orderBy("key")) - 1
    return vertices.withColumn("rank", rank).join(start, F.col("deg") == F.col("d")).select((F.col("before") + F.col("rank")).alias("vid"), "key", "deg")


def drop_isolated(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices with an arc of their own."""
    return vertices.join(edges.select(F.col("src").alias("vid")).distinct(), "vid", "left_semi")


def number_slots(arcs: DataFrame) -> DataFrame:
    """arcs(src, dst, ...) with each one's place among those of its source, by dst: a range sort, so no task sorts a whole hub."""
    sorted_ = arcs.repartitionByRange("src", "dst").sortWithinPartitions("src", "dst")
    sorted_ = cut(sorted_.withColumn("at", F.monotonically_increasing_id()))
    part = F.shiftright("at", 33)
    sizes = sorted_.groupBy(part.alias("p")).agg(F.count("*").alias("n"))
    before = sizes.select("p", (F.sum("n").over(W.orderBy("p")) - F.col("n")).alias("before"))
    placed = sorted_.join(F.broadcast(before), part == F.col("p")).withColumn("at", F.col("before") + F.col("at").bitwiseAND(F.lit((1 << 33) - 1))).drop("p", "before")
    first = cut(placed.groupBy("src").agg(F.min("at").alias("first")))
    return placed.join(first, "src").withColumn("slot", F.col("at") - F.col("first")).drop("at", "first")


def running_weights(slots: DataFrame, chunk: int = 16) -> DataFrame:
    """slots with `low`, the weights before each slot of its source: sums inside runs of 2^chunk slots, and of runs."""
    rows = slots.withColumn("run", F.shiftright("slot", chunk))
    runs = rows.groupBy("src", "run").agg(F.sum("weight").alias("w"))
    runs = cut(runs.select("src", "run", (F.sum("w").over(W.partitionBy("src").orderBy("run")) - F.col("w")).alias("base")))
    inside = F.sum("weight").over(W.partitionBy("src", "run").orderBy("slot")) - F.col("weight")
    return rows.withColumn("inside", inside).join(runs, ["src", "run"]).withColumn("low", F.col("base") + F.col("inside")).drop("run", "inside", "base")


def order_by_degree(edges: DataFrame) -> OrderedGraph:
    """edges(a, b, weight) between keys to an ordered graph. Sinks of a directed graph stay, with degree 0, at the end."""
    out = degrees(edges)
    sinks = edges.select(F.col("b").alias("key")).distinct().join(out, "key", "left_anti").select("key", F.lit(0).cast("long").alias("deg"))
    vertices = cut(number_vertices(out.unionAll(sinks)))
    a = vertices.select(F.col("vid").alias("src"), F.col("key").alias("a"))
    b = vertices.select(F.col("vid").alias("dst"), F.col("key").alias("b"), F.col("deg").alias("dst_deg"))
    numbered = number_slots(edges.join(a, "a").join(b, "b").select("src", "dst", "dst_deg", "weight"))
    even = numbered.agg(F.count("*"), F.min("weight"), F.max("weight")).first()
    placed = numbered.withColumn("low", F.col("slot")) if even[1] == even[2] == 1 else running_weights(numbered)
    slots = cut_bucketed(placed.select("src", "slot", "dst", "dst_deg", "weight", "low"), even[0] >> 20, "src", "slot")
    n = vertices.count(), even[0]
    return OrderedGraph(vertices, slots.select("src", "dst", "weight"), slots, *n)


_GRAPHS: dict[tuple, OrderedGraph] = {}


def ordered_graph(spark: SparkSession, sf_dir: str, name: str) -> OrderedGraph:
    """A named graph, ordered once for each session and input."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _GRAPHS:
        _GRAPHS[key] = order_by_degree(arcs(spark, sf_dir, name))
    return _GRAPHS[key]


def ordered_sql(name: str, raw: str | None = None) -> str:
    """CTEs raw, v(vid, key, deg) and sl(src, slot, dst, dd, weight, low) of a named graph, or of the CTEs `raw`."""
    return f"""{raw or arcs_sql(name)},
d AS (SELECT a AS key, count(*)::BIGINT AS deg FROM raw GROUP BY a UNION ALL SELECT DISTINCT b, 0::BIGINT FROM raw WHERE b NOT IN (SELECT a FROM raw)),
v AS MATERIALIZED (SELECT (row_number() OVER (ORDER BY deg DESC, key) - 1)::BIGINT AS vid, key, deg FROM d),
sl AS MATERIALIZED (SELECT x.vid AS src, (row_number() OVER (PARTITION BY x.vid ORDER BY y.vid) - 1)::BIGINT AS slot, y.vid AS dst, y.deg AS dd, weight,
  (sum(weight) OVER (PARTITION BY x.vid ORDER BY y.vid) - weight)::BIGINT AS low FROM raw JOIN v x ON x.key = raw.a JOIN v y ON y.key = raw.b)"""


def bucket_of(vid: Column, n: int) -> Column:
    """Degree bucket 1 to 4 of a vertex number."""
    c = F.lit(4)
    for i, share in reversed(list(enumerate(CUTS))):
        c = F.when(vid < -int(-share * n // 1), i + 1).otherwise(c)
    return c.cast("long")


def bucket_sql(vid: str) -> str:
    n = "(SELECT count(*) FROM v)"
    return "(CASE " + " ".join(f"WHEN {vid} < ceil({share} * {n}) THEN {i + 1}" for i, share in enumerate(CUTS)) + " ELSE 4 END)::BIGINT"


def degree_buckets(og: OrderedGraph, visits: DataFrame | None = None) -> DataFrame:
    """Vertices, mean degree and share of arcs of each bucket, and of visits(vid, n) where given."""
    rows = og.vertices.withColumn("bucket", bucket_of(F.col("vid"), og.n_vertices))
    out = rows.groupBy("bucket").agg(F.count("*").alias("vertices"), F.round(F.avg("deg"), 6).alias("mean_degree"), F.round(100 * F.sum("deg") / og.n_edges, 6).alias("edge_pct"))
    if visits is None:
        return out
    seen = visits.withColumn("bucket", bucket_of(F.col("vid"), og.n_vertices)).groupBy("bucket").agg(F.sum("n").alias("visits"))
    total = W.partitionBy()
    return out.join(seen, "bucket").withColumn("visit_pct", F.round(100 * F.col("visits") / F.sum("visits").over(total), 6))


def group_shift(n_vertices: int, target: int = 128) -> int:
    """Bits of a group's size: the largest power of 2 that gives at least target / 2 groups, and at most target."""
    shift = 0
    while -(-n_vertices // (1 << shift)) > target:
        shift += 1
    return shift


def make_groups(og: OrderedGraph, target: int = 128) -> DataFrame:
    """Groups of equal power-of-2 size, the last one ragged: group_id, first_vid, n_vertices, n_edges, and degree range."""
    shift = group_shift(og.n_vertices, target)
    rows = og.vertices.where("deg > 0").groupBy(F.shiftright("vid", shift).alias("group_id"))
    return rows.agg(F.min("vid").alias("first_vid"), F.count("*").alias("n_vertices"), F.sum("deg").alias("n_edges"), F.max("deg").alias("max_deg"), F.min("deg").alias("min_deg"))
