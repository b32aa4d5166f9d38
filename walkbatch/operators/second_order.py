"""Second-order walks: a candidate weighs 1/p if it is the previous stop, 1 if the previous stop links to it, 1/q otherwise.

Weights are kept as whole numbers (back, common, far), so both engines compare alike. The exact form sums the weights of all
arcs of a walker's vertex; the rejection form proposes uniformly and accepts by weight, with one batched membership join a round.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.functions.rng import below, mix32_sql, with_mix32
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.operators.walk import WalkRun, begin, direct_sample
from walkbatch.sources.tables import StepTable, cut

REJECT_SEED = 404


@dataclass(frozen=True)
class SecondOrder:
    """Weights in proportion to 1/p, 1 and 1/q: p = 2, q = 1/2 is (1, 2, 4)."""

    back: int = 1
    common: int = 2
    far: int = 4

    @property
    def most(self) -> int:
        return max(self.back, self.common, self.far)


def has_edge(pairs: DataFrame, og: OrderedGraph, a: str, b: str) -> DataFrame:
    """pairs with a boolean `linked`: is there an arc from a to b. One join for all pairs; distinct arcs keep rows single."""
    arcs = og.edges.select(F.col("src").alias(a), F.col("dst").alias(b), F.lit(True).alias("linked"))
    return pairs.join(arcs, [a, b], "left").withColumn("linked", F.coalesce("linked", F.lit(False)))


def weight_of(law: SecondOrder, candidate: str, prev: str):
    return F.when(F.col(candidate) == F.col(prev), law.back).when(F.col("linked"), law.common).otherwise(law.far).cast("long")


def exact_step(walkers: DataFrame, og: OrderedGraph, law: SecondOrder, step: int, seed: int = 1) -> DataFrame:
    """walkers(wid, vid, prev, deg) by inverse distribution over all arcs of their vertex: degree rows a walker."""
    rows = with_mix32(walkers, "h", F.col("wid"), F.lit(step), seed).withColumnRenamed("vid", "src")
    arcs = rows.join(og.slots.select("src", "slot", "dst", "dst_deg"), "src")
    arcs = has_edge(arcs, og, "prev", "dst").withColumn("weight", weight_of(law, "dst", "prev"))
    mine = W.partitionBy("wid")
    arcs = arcs.withColumn("high", F.sum("weight").over(mine.orderBy("slot"))).withColumn("total", F.sum("weight").over(mine))
    point = below(F.col("h"), F.col("total"))
    hit = arcs.where((point < F.col("high")) & (point >= F.col("high") - F.col("weight")))
    return hit.select("wid", "src", F.col("dst").alias("vid"), F.col("dst_deg").alias("deg"))


def rejection_step(walkers: DataFrame, og: OrderedGraph, law: SecondOrder, step: int, seed: int = 1, rounds: int = 8) -> DataFrame:
    """Proposals in rounds, each a slot join and one membership join; walkers left after the last round take the exact step."""
    left, done = walkers, None
    for r in range(rounds):
        rows = with_mix32(left, "h", F.col("wid"), F.lit(step * 64 + r), seed)
        rows = with_mix32(rows, "u", F.col("wid"), F.lit(step * 64 + r), REJECT_SEED)
        rows = rows.withColumn("slot", below(F.col("h"), F.col("deg"))).withColumnRenamed("vid", "src")
        rows = rows.join(og.slots.select("src", "slot", "dst", "dst_deg"), ["src", "slot"])
        rows = cut(has_edge(rows, og, "prev", "dst").withColumn("ok", below(F.col("u"), F.lit(law.most)) < weight_of(law, "dst", "prev")))
        yes = rows.where("ok").select("wid", "src", F.col("dst").alias("vid"), F.col("dst_deg").alias("deg"))
        done = yes if done is None else done.unionByName(yes)
        left = rows.where("not ok").select("wid", F.col("src").alias("vid"), "prev", "deg")
    return done.unionByName(exact_step(left, og, law, step, seed))


def second_order_walk(og: OrderedGraph, start: DataFrame, n_steps: int, law: SecondOrder = SecondOrder(), seed: int = 1, exact: bool = False) -> WalkRun:
    """By rejection, or by the exact form. The first step is uniform, as there is no previous stop."""
    table = StepTable(og.vertices.sparkSession)
    now = table.add(begin(start), 0)
    for step in range(1, n_steps + 1):
        now = now.where("deg > 0").select("wid", "vid", F.col("src").alias("prev"), "deg")
        if step == 1:
            moved = direct_sample(now.drop("prev"), og, step, seed)
        else:
            moved = (exact_step if exact else rejection_step)(now, og, law, step, seed)
        now = table.add(moved.select("wid", "src", "vid", "deg"), step)
    return WalkRun(table.all(), n_steps)


def second_order_sql(graph_ctes: str, start: str, n_steps: int, law: SecondOrder = SecondOrder(), seed: int = 1) -> str:
    """CTEs s0.. and w(wid, step, src, vid, deg) of the exact form."""
    ctes = [f"s0 AS MATERIALIZED (SELECT wid, NULL::BIGINT AS src, vid, deg FROM ({start}))"]
    for i in range(1, n_steps + 1):
        drawn = f"SELECT *, {mix32_sql('h', 'wid', str(i), seed)} FROM s{i - 1} WHERE deg > 0"
        if i == 1:
            ctes.append(f"s1 AS MATERIALIZED (SELECT y.wid, y.vid AS src, sl.dst AS vid, sl.dd AS deg FROM ({drawn}) y JOIN sl ON sl.src = y.vid AND sl.slot = (y.h * y.deg) >> 32)")
            continue
        weight = f"CASE WHEN sl.dst = y.src THEN {law.back} WHEN e.src IS NOT NULL THEN {law.common} ELSE {law.far} END"
        arcs = f"SELECT y.wid, y.vid AS stop, y.h, sl.dst, sl.dd, sl.slot, {weight} AS wt FROM ({drawn}) y JOIN sl ON sl.src = y.vid LEFT JOIN sl e ON e.src = y.src AND e.dst = sl.dst"
        sums = f"SELECT *, sum(wt) OVER (PARTITION BY wid ORDER BY slot)::BIGINT AS high, sum(wt) OVER (PARTITION BY wid)::BIGINT AS total FROM ({arcs})"
        ctes.append(f"s{i} AS MATERIALIZED (SELECT wid, stop AS src, dst AS vid, dd AS deg FROM ({sums}) WHERE (h * total) >> 32 < high AND (h * total) >> 32 >= high - wt)")
    union = " UNION ALL ".join(f"SELECT wid, {i} AS step, src, vid, deg FROM s{i}" for i in range(n_steps + 1))
    return f"{graph_ctes}, {', '.join(ctes)}, w AS ({union})"
