"""Graphs from the given tables, each as Spark columns and as SQL text: distinct arcs (a, b) between keys, both ways.

Keys are longs (2 * key + side where two tables meet) or strings.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.sources.tables import read_table


@dataclass(frozen=True)
class GraphSource:
    """build: links (a, b) in either direction; sql: the same; directed graphs keep the direction, weights add up."""

    build: Callable[[SparkSession, str], DataFrame]
    sql: str
    directed: bool = False
    weighted: bool = False


def _sides(df: DataFrame, a: str, b: str) -> DataFrame:
    return df.select((F.col(a).cast("long") * 2).alias("a"), (F.col(b).cast("long") * 2 + 1).alias("b"))


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sides(read_table(spark, sf_dir, "lineitem"), "l_partkey", "l_suppkey")


def customer_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = read_table(spark, sf_dir, "lineitem"), read_table(spark, sf_dir, "orders")
    return _sides(lines.join(orders, lines.l_orderkey == orders.o_orderkey), "o_custkey", "l_partkey")


def customer_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = read_table(spark, sf_dir, "lineitem"), read_table(spark, sf_dir, "orders")
    return _sides(lines.join(orders, lines.l_orderkey == orders.o_orderkey), "o_custkey", "l_suppkey")


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").cast("long").alias("p")).distinct()
    return lines.select("l_orderkey", F.col("p").alias("a")).join(lines.select("l_orderkey", F.col("p").alias("b")), "l_orderkey").where("a < b").select("a", "b")


def page_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = read_table(spark, sf_dir, "pages").select("url", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("to"))
    return links.select(F.concat(F.lit("u:"), "url").alias("a"), F.concat(F.lit("p:"), "to").alias("b"))


def adjacent_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "")
    docs = read_table(spark, sf_dir, "documents").select(words.alias("w")).where(F.size("w") > 1)
    pairs = F.arrays_zip(F.slice("w", 1, F.size("w") - 1).alias("a"), F.slice("w", 2, F.size("w") - 1).alias("b"))
    return docs.select(F.inline(pairs)).toDF("a", "b").where("a <> b")


def user_event_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read_table(spark, sf_dir, "events")
    key = F.concat(F.lit("e:"), "event_type", F.lit("|"), F.coalesce(F.get_json_object("props", "$.k").cast("string"), F.lit("")))
    return events.select(F.concat(F.lit("u:"), F.col("user_id").cast("string")).alias("a"), key.alias("b"))


def geography_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = lambda kind, key: F.concat(F.lit(kind), F.col(key).cast("string"))
    read = lambda t: read_table(spark, sf_dir, t)
    return (
        read("customer").select(name("c:", "c_custkey").alias("a"), name("n:", "c_nationkey").alias("b"))
        .unionAll(read("supplier").select(name("s:", "s_suppkey").alias("a"), name("n:", "s_nationkey").alias("b")))
        .unionAll(read("nation").select(name("n:", "n_nationkey").alias("a"), name("r:", "n_regionkey").alias("b")))
    )


def event_transitions(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = W.partitionBy("user_id").orderBy("ts", "event_id")
    return read_table(spark, sf_dir, "events").select(F.lag("event_type").over(order).alias("a"), F.col("event_type").alias("b")).where("a is not null")


GRAPHS: dict[str, GraphSource] = {
    "part_supplier": GraphSource(part_supplier, "SELECT 2 * l_partkey::BIGINT AS a, 2 * l_suppkey::BIGINT + 1 AS b FROM lineitem"),
    "customer_part": GraphSource(customer_part, "SELECT 2 * o_custkey::BIGINT AS a, 2 * l_partkey::BIGINT + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "customer_supplier": GraphSource(customer_supplier, "SELECT 2 * o_custkey::BIGINT AS a, 2 * l_suppkey::BIGINT + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "copurchase": GraphSource(copurchase, "SELECT x.l_partkey::BIGINT AS a, y.l_partkey::BIGINT AS b FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey"),
    "page_paths": GraphSource(page_paths, "SELECT 'u:' || url AS a, 'p:' || unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS b FROM pages"),
    "adjacent_words": GraphSource(
        adjacent_words,
        r"SELECT u.a, u.b FROM (SELECT unnest(list_transform(range(1, len(w)), lambda i: {'a': w[i], 'b': w[i + 1]})) AS u FROM (SELECT list_filter(string_split_regex(lower(text), '\s+'), lambda x: x <> '') AS w FROM documents)) WHERE u.a <> u.b",
    ),
    "user_event_keys": GraphSource(user_event_keys, "SELECT 'u:' || user_id AS a, 'e:' || event_type || '|' || coalesce(json_extract_string(props, '$.k'), '') AS b FROM events"),
    "geography_tree": GraphSource(
        geography_tree,
        "SELECT 'c:' || c_custkey AS a, 'n:' || c_nationkey AS b FROM customer UNION ALL SELECT 's:' || s_suppkey, 'n:' || s_nationkey FROM supplier UNION ALL SELECT 'n:' || n_nationkey, 'r:' || n_regionkey FROM nation",
    ),
    "event_transitions": GraphSource(
        event_transitions,
        "SELECT a, b FROM (SELECT lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS a, event_type AS b FROM events) WHERE a IS NOT NULL",
        directed=True,
        weighted=True,
    ),
    "part_to_supplier": GraphSource(part_supplier, "SELECT 2 * l_partkey::BIGINT AS a, 2 * l_suppkey::BIGINT + 1 AS b FROM lineitem", directed=True),
}


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 16, block: int = 2048) -> DataFrame:
    """Arcs (a, b, cosine, rank) from each vector to its k nearest by cosine, rounded to 6 places, ties to the smaller id.

    All vectors are the stated query set. They are compared in pairs of blocks; a task holds two blocks and returns k rows
    for each query, so neither a cross join nor all pairs arise.
    """
    vectors = read_table(spark, sf_dir, "embeddings").where("embedding is not null").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    blocks = max(1, -(-vectors.count() // block))
    dealt = vectors.withColumn("mine", F.pmod("vec_id", F.lit(blocks))).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    queries = dealt.select("vec_id", "v", F.col("mine").cast("int").alias("i"), F.col("other").alias("j"), F.lit(True).alias("query"))
    stored = dealt.select("vec_id", "v", F.col("other").alias("i"), F.col("mine").cast("int").alias("j"), F.lit(False).alias("query"))

    def nearest(table: pa.Table) -> pa.Table:
        ids, side = table["vec_id"].to_numpy(), table["query"].to_numpy()
        x = np.array(table["v"].to_pylist(), np.float64)
        x = x / np.linalg.norm(x, axis=1, keepdims=True)
        q, s = np.flatnonzero(side), np.flatnonzero(~side)
        cosine = np.round(x[q] @ x[s].T, 6)
        cosine[ids[q][:, None] == ids[s][None, :]] = -2
        order = np.lexsort((np.broadcast_to(ids[s], cosine.shape), -cosine), axis=1)[:, :k]
        rows = np.repeat(np.arange(len(q)), order.shape[1])
        found = cosine[rows, order.ravel()]
        keep = found > -2
        return pa.table({"a": ids[q][rows][keep], "b": ids[s][order.ravel()][keep], "cosine": found[keep]})

    scored = queries.unionAll(stored).groupBy("i", "j").applyInArrow(nearest, "a long, b long, cosine double")
    best = W.partitionBy("a").orderBy(F.desc("cosine"), "b")
    return scored.withColumn("rank", F.row_number().over(best).cast("long")).where(F.col("rank") <= k)


def arcs(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Distinct arcs (a, b, weight) without self-loops unless directed; undirected graphs have both directions."""
    g = GRAPHS[name]
    links = g.build(spark, sf_dir).where("a is not null and b is not null")
    if not g.directed:
        links = links.where("a <> b")
        links = links.unionAll(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    return links.groupBy("a", "b").agg(F.count("*").alias("weight")) if g.weighted else links.distinct().withColumn("weight", F.lit(1).cast("long"))


def arcs_sql(name: str) -> str:
    """CTEs l0 and raw(a, b, weight)."""
    g = GRAPHS[name]
    links = "l0" if g.directed else "(SELECT a, b FROM l0 WHERE a <> b UNION ALL SELECT b, a FROM l0 WHERE a <> b)"
    return f"l0 AS ({g.sql}), raw AS (SELECT a, b, {'count(*)' if g.weighted else '1'}::BIGINT AS weight FROM {links} GROUP BY a, b)"
