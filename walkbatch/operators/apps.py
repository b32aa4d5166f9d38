"""What walks are for: scores, samples, pairs for training, estimates and recommendations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.functions.rng import below, with_mix32
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.operators.walk import STOP_SEED, WalkRun, draw, walk
from walkbatch.sources.tables import cut


def visit_scores(run: WalkRun) -> DataFrame:
    """Visits of each vertex over all stops."""
    return run.steps.groupBy("vid").agg(F.count("*").alias("visits"))


def pagerank_power(og: OrderedGraph, alpha: float = 0.15, rounds: int = 10) -> DataFrame:
    """(vid, score) by power iteration: each round one join and one sum; sinks spread over all vertices."""
    n = og.n_vertices
    degree = og.vertices.select("vid", "deg")
    arcs = og.edges.select("src", "dst").join(degree.withColumnsRenamed({"vid": "src"}), "src")
    score = degree.select("vid", F.lit(1.0 / n).alias("score"))
    for r in range(rounds):
        flow = arcs.join(score.withColumnRenamed("vid", "src"), "src").groupBy(F.col("dst").alias("vid")).agg(F.sum(F.col("score") / F.col("deg")).alias("flow"))
        lost = score.join(degree.where("deg = 0"), "vid").agg(F.coalesce(F.sum("score"), F.lit(0.0)).alias("lost"))
        score = degree.select("vid").join(flow, "vid", "left").crossJoin(F.broadcast(lost)).select("vid", (F.lit(alpha / n) + (1 - alpha) * (F.coalesce("flow", F.lit(0.0)) + F.col("lost") / n)).alias("score"))
        if r % 2 == 1:  # each round reads the one before twice
            score = cut(score)
    return score


def walk_scores(og: OrderedGraph, start: DataFrame, alpha: float, max_steps: int | None = None, by_source: bool = False) -> DataFrame:
    """Last stops of walks that end with chance alpha before each step, or at a sink: scores for all vertices, or for each source.

    Rounds of four steps go on until no walker is left. With max_steps, walkers that are left after it count where they stand.
    """
    by = ["source", "vid"] if by_source else ["vid"]
    if max_steps is not None:
        run = walk(og, start, max_steps, stop=alpha)
        last = run.steps.groupBy("wid").agg(F.max_by("vid", "step").alias("vid"), F.min_by("vid", "step").alias("source"))
        return last.groupBy(*by).agg(F.count("*").alias("n"))
    if int(alpha * (1 << 32)) < 1:
        raise ValueError("without max_steps, walks need a chance to end")
    slots = og.slots.select(F.col("src").alias("vid"), "slot", "dst", "dst_deg")
    now, last, step = start.select("wid", F.col("vid").alias("source"), "vid", "deg", F.lit(False).alias("done")), None, 0
    while last is None or not now.isEmpty():
        for _ in range(4):
            step += 1
            now = with_mix32(now, "h", F.col("wid"), F.lit(step), STOP_SEED)
            now = now.withColumn("done", F.col("done") | (F.col("deg") == 0) | (F.col("h") < int(alpha * (1 << 32)))).drop("h")
            now = draw(now, step, 1).withColumn("slot", F.when(~F.col("done"), below(F.col("h"), F.col("deg"))))
            now = now.join(slots, ["vid", "slot"], "left").select("wid", "source", F.coalesce("dst", "vid").alias("vid"), F.coalesce("dst_deg", "deg").alias("deg"), "done")
        rows = cut(now)
        ended = rows.where("done").groupBy(*by).agg(F.count("*").alias("n"))
        last = ended if last is None else last.unionByName(ended)
        now = rows.where("not done")
    return last.groupBy(*by).agg(F.sum("n").alias("n"))


def walk_subgraph(og: OrderedGraph, run: WalkRun) -> DataFrame:
    """Arcs between vertices that a run visits."""
    seen = run.steps.select("vid").distinct()
    return og.edges.join(seen.withColumnRenamed("vid", "src"), "src", "left_semi").join(seen.withColumnRenamed("vid", "dst"), "dst", "left_semi").select("src", "dst")


def neighbor_sample(og: OrderedGraph, seeds: DataFrame, fanouts: tuple[int, ...], seed: int = 7) -> DataFrame:
    """(hop, src, dst): up to fanout arcs of each vertex of the last hop, those with the smallest hashes, without repeats."""
    front, out = seeds.select("vid").distinct(), None
    for hop, fanout in enumerate(fanouts, 1):
        rows = og.edges.join(front.withColumnRenamed("vid", "src"), "src", "left_semi").select("src", "dst")
        rows = with_mix32(rows, "h", F.col("src"), F.col("dst"), seed + hop)
        rank = F.row_number().over(W.partitionBy("src").orderBy("h", "dst"))
        rows = rows.withColumn("r", rank).where(F.col("r") <= fanout).select(F.lit(hop).alias("hop"), "src", "dst")
        out = rows if out is None else out.unionByName(rows)
        front = rows.select(F.col("dst").alias("vid")).distinct()
    return out


def skipgram_pairs(run: WalkRun, window: int) -> DataFrame:
    """(u, v, n): how often v stands within `window` steps of u on a walk."""
    steps = run.steps.select("wid", "step", "vid")
    near = steps.select("wid", F.col("vid").alias("u"), F.explode(F.array(*(F.col("step") + d for d in range(-window, window + 1) if d))).alias("step"))
    return near.join(steps.withColumnRenamed("vid", "v"), ["wid", "step"]).groupBy("u", "v").agg(F.count("*").alias("n"))


def negative_pairs(og: OrderedGraph, per_vertex: int, seed: int = 9) -> DataFrame:
    """(u, v): for each vertex so many others drawn alike; pairs that are arcs or u = v are left out."""
    rows = og.vertices.select(F.col("vid").alias("u"), F.explode(F.sequence(F.lit(0), F.lit(per_vertex - 1))).alias("k"))
    rows = with_mix32(rows, "h", F.col("u"), F.col("k"), seed).select("u", below(F.col("h"), F.lit(og.n_vertices)).alias("v")).where("u <> v").distinct()
    return rows.join(og.edges, (F.col("u") == F.col("src")) & (F.col("v") == F.col("dst")), "left_anti")


def estimate_mean(run: WalkRun, value: Column) -> DataFrame:
    """Mean of a value over vertices, from visits in proportion to degree: a sum of value / degree over one of 1 / degree."""
    rows = run.steps.where("step > 0 and deg > 0")
    return rows.agg(F.round(F.sum(value / F.col("deg")) / F.sum(1 / F.col("deg")), 6).alias("estimate"), F.count("*").alias("samples"))


def estimate_size(run: WalkRun) -> DataFrame:
    """Number of vertices from collisions of last stops, weighted by degree."""
    last = run.steps.where(F.col("step") == run.n_steps).where("deg > 0")
    sums = last.agg(F.count("*").alias("n"), F.sum("deg").alias("d"), F.sum(1 / F.col("deg")).alias("inv"))
    hits = last.groupBy("vid").agg(F.count("*").alias("c")).agg(F.sum(F.col("c") * (F.col("c") - 1)).alias("pairs"))
    return sums.crossJoin(F.broadcast(hits)).select(F.round(F.col("d") * F.col("inv") * (F.col("n") - 1) / (F.col("n") * F.greatest("pairs", F.lit(1))), 6).alias("estimate"))


def recommend(og: OrderedGraph, run: WalkRun, k: int) -> DataFrame:
    """(source, vid, visits, rank): the k vertices that walks from each source visit most and that it has no arc to."""
    home = run.steps.where("step = 0").select("wid", F.col("vid").alias("source"))
    rows = run.steps.where("step > 0").select("wid", "vid").join(home, "wid").groupBy("source", "vid").agg(F.count("*").alias("visits")).where("source <> vid")
    rows = rows.join(og.edges, (F.col("source") == F.col("src")) & (F.col("vid") == F.col("dst")), "left_anti")
    rank = F.row_number().over(W.partitionBy("source").orderBy(F.desc("visits"), "vid"))
    return rows.withColumn("rank", rank.cast("long")).where(F.col("rank") <= k)


def label_share(og: OrderedGraph, run: WalkRun, labels: DataFrame) -> DataFrame:
    """By step: walkers, those on a vertex with the label of the one they started on, and their share. labels(key, label)."""
    named = og.vertices.join(labels, "key").select("vid", "label")
    home = run.steps.where("step = 0").select("wid", "vid").join(named, "vid").select("wid", F.col("label").alias("first"))
    rows = run.steps.select("wid", "step", "vid").join(named, "vid").join(home, "wid")
    same = F.count_if(F.col("label") == F.col("first"))
    return rows.groupBy(F.col("step").cast("long").alias("step")).agg(F.count("*").alias("walkers"), same.alias("same"), F.round(same / F.count("*"), 6).alias("share"))


def path_predicates(run: WalkRun, vid: int) -> DataFrame:
    """Walks, those that contain a vertex, those that return to their start, and mean distinct vertices."""
    rows = run.steps.groupBy("wid").agg(F.array_sort(F.collect_list(F.struct("step", "vid"))).alias("s")).select(F.transform("s", lambda x: x["vid"]).alias("path"))
    back = F.array_contains(F.slice("path", 2, F.greatest(F.size("path") - 1, F.lit(1))), F.get("path", F.lit(0)))
    return rows.agg(F.count("*").alias("walks"), F.count_if(F.array_contains("path", vid)).alias("contain"), F.count_if(back).alias("return_"), F.round(F.avg(F.size(F.array_distinct("path"))), 6).alias("mean_distinct"))
