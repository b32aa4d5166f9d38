"""Registered queries of streams and of functions that users define, with SQL twins of their final results."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.functions.rng import mix32, mix32_sql
from walkbatch.operators.kernels import collect_csr, run_csr
from walkbatch.operators.ordering import ordered_graph, ordered_sql
from walkbatch.operators.walk import init_by_vertex, start_sql, walk, walk_sql
from walkbatch.sources.tables import read_table
from walkbatch.streaming import streams

QUERIES, ORACLES = {}, {}


def add(name, query, sql=None):
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


_on = lambda work, mode: lambda spark, sf_dir: streams.drain(work(streams.event_stream(spark, sf_dir)), mode)
add("stream_tumbling", _on(streams.tumbling, "complete"), "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", _on(streams.sliding, "complete"), "SELECT epoch(time_bucket(INTERVAL 1 HOUR, ts))::BIGINT - 3600 * k AS start, count(*) AS n FROM events, range(2) r(k) GROUP BY 1")
add(
    "stream_session",
    _on(lambda e: streams.sessions(streams.until_end(e)), "append"),
    """SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM
    (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""",
)
add("stream_dedup", _on(lambda e: streams.deduplicated(e).select("event_id"), "append"), "SELECT DISTINCT event_id FROM events")
add("stream_static_join", lambda s, d: streams.drain(streams.with_users(streams.event_stream(s, d), read_table(s, d, "customer")).select("event_id", "c_mktsegment")), "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
add("stream_interval_join", _on(lambda e: streams.pairs_within(e, "view", "click"), "append"), "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'click'")


def _walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = streams.drain(streams.walking(streams.event_stream(spark, sf_dir), 97), "update")
    return out.groupBy("user_id").agg(F.max_by(F.struct("place", "step"), "step").alias("s")).select("user_id", "s.place", "s.step")


add(
    "stream_stateful_walk",
    _walk,
    f"""SELECT user_id, ((user_id % 97 + sum(CASE WHEN h >> 31 = 1 THEN 1 ELSE -1 END)) % 97 + 97)::BIGINT % 97 AS place, count(*) AS step FROM
    (SELECT user_id, {mix32_sql('h', 'user_id', 'step')} FROM (SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS step FROM events)) GROUP BY user_id""",
)


def _draws(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A column function over Arrow batches: draws for walkers, one for each line of an order."""

    @F.pandas_udf("long")
    def drawn(wid: pd.Series, step: pd.Series) -> pd.Series:
        return pd.Series(mix32(wid.to_numpy(), step.to_numpy()).astype(np.int64))

    lines = read_table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("wid"), F.col("l_linenumber").alias("step"))
    return lines.select("wid", "step", drawn("wid", "step").alias("h"))


add("udf_scalar_arrow", _draws, f"SELECT wid, step, h FROM (SELECT l_orderkey AS wid, l_linenumber AS step, {mix32_sql('h', 'l_orderkey', 'l_linenumber')} FROM lineitem)")


def _chi2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An aggregate over Arrow batches: chi-square of the counts of a vertex."""

    @F.pandas_udf("double")
    def chi2(n: pd.Series, deg: pd.Series) -> float:
        moves, d = float(n.sum()), float(deg.iloc[0])
        return round(float((n.astype(float) ** 2).sum()) * d / moves - moves, 6)

    og = ordered_graph(spark, sf_dir, "page_paths")
    seen = walk(og, init_by_vertex(og, 20), 3).steps.where("step > 0").groupBy("src", "vid").agg(F.count("*").alias("n"))
    return seen.join(og.vertices.select(F.col("vid").alias("src"), "deg"), "src").groupBy("src").agg(chi2("n", "deg").alias("chi2"))


add("udaf_chi2", _chi2, f"WITH RECURSIVE {walk_sql(ordered_sql('page_paths'), start_sql('vertex', 20), 3)} SELECT src, round(sum(n * n) * any_value(deg) / sum(n) - sum(n), 6)::DOUBLE AS chi2 FROM (SELECT src, vid AS dst, count(*) AS n FROM w WHERE step > 0 GROUP BY 1, 2) JOIN v ON v.vid = src GROUP BY src")


def _udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A table function: walks from a start, for use in LATERAL joins."""
    csr = collect_csr(ordered_graph(spark, sf_dir, "page_paths"))

    class RandomWalk:
        def eval(self, wid: int, start: int, n: int):
            stops = run_csr(csr, np.array([start]), np.array([wid]), n)[:, 0]
            for step, vid in enumerate(stops.tolist()):
                if vid >= 0:
                    yield step, vid

    spark.udtf.register("wb_random_walk", F.udtf(RandomWalk, returnType="step int, vid long"))
    spark.range(50).createOrReplaceTempView("wb_starts")
    return spark.sql("SELECT s.id AS wid, cast(w.step AS bigint) AS step, w.vid FROM wb_starts s, LATERAL wb_random_walk(s.id, s.id, 5) w")


add("udtf_walk", _udtf, f"WITH RECURSIVE {walk_sql(ordered_sql('page_paths'), 'SELECT vid AS wid, vid, deg FROM v WHERE vid < 50', 5)} SELECT wid, step::BIGINT AS step, vid FROM w")


def _sql_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A function in SQL: the part of a vertex."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION wb_part_of(v BIGINT, bits INT) RETURNS BIGINT RETURN shiftright(v, bits)")
    ordered_graph(spark, sf_dir, "part_supplier").vertices.createOrReplaceTempView("wb_vertices")
    return spark.sql("SELECT wb_part_of(vid, 6) AS part, count(*) AS n FROM wb_vertices GROUP BY 1")


add("udf_sql_function", _sql_function, f"WITH {ordered_sql('part_supplier')} SELECT vid >> 6 AS part, count(*) AS n FROM v GROUP BY 1")
