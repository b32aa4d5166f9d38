"""Measures of runs and plans: shares of visits, moves between partitions, mobility, accuracy of the law, model times and bytes."""

from __future__ import annotations

import math
import time
from collections import OrderedDict
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.functions.rng import mix32
from walkbatch.operators.ordering import OrderedGraph, degree_buckets
from walkbatch.operators.walk import WalkRun
from walkbatch.plans import model


def graph_size(og: OrderedGraph) -> DataFrame:
    """Vertices, arcs, and bytes of compressed adjacency: 4 for each arc and 12 for each vertex."""
    return og.vertices.agg(F.count("*").alias("vertices"), F.sum("deg").alias("arcs")).withColumn("csr_bytes", 4 * F.col("arcs") + 12 * F.col("vertices"))


def low_degree_share(og: OrderedGraph) -> DataFrame:
    """Percent of vertices of degree 1 and of degree 2."""
    share = lambda d: F.round(100 * F.count_if(F.col("deg") == d) / F.count("*"), 6)
    return og.vertices.where("deg > 0").agg(share(1).alias("degree_1_pct"), share(2).alias("degree_2_pct"))


def visits(run: WalkRun) -> DataFrame:
    return run.steps.where("step > 0").groupBy("vid").agg(F.count("*").alias("n"))


def visit_share(run: WalkRun, og: OrderedGraph) -> DataFrame:
    return degree_buckets(og, visits(run))


def cross_partition_moves(run: WalkRun, part: Callable[[Column], Column]) -> DataFrame:
    """By step: moves, those that change the partition, and their share."""
    rows = run.steps.where("step > 0").select("step", (part(F.col("src")) != part(F.col("vid"))).alias("out"))
    return rows.groupBy("step").agg(F.count("*").alias("moves"), F.count_if("out").alias("crossing"), F.round(F.count_if("out") / F.count("*"), 6).alias("share"))


def mobility(run: WalkRun) -> DataFrame:
    """Mean distinct vertices a walk, and mean stops."""
    each = run.steps.groupBy("wid").agg(F.countDistinct("vid").alias("distinct"), F.count("*").alias("stops"))
    return each.agg(F.round(F.avg("distinct"), 6).alias("mean_distinct"), F.round(F.avg("stops"), 6).alias("mean_stops"), F.count("*").alias("walkers"))


def diameter_estimate(og: OrderedGraph, start: int = 0, sweeps: int = 2) -> int:
    """The longest shortest path from a far vertex, found by breadth-first sweeps; a round is one join."""
    from walkbatch.sources.tables import cut

    far, depth = start, 0
    for _ in range(sweeps):
        seen = og.vertices.where(F.col("vid") == far).select("vid")
        front, depth = seen, 0
        while True:
            step = og.edges.join(front.withColumnRenamed("vid", "src"), "src").select(F.col("dst").alias("vid")).distinct()
            new = cut(step.join(seen, "vid", "left_anti"))
            if new.isEmpty():
                break
            depth, seen, front = depth + 1, cut(seen.unionAll(new)), new
        far = front.agg(F.max("vid")).first()[0]
    return depth


def plan_profile(vps: DataFrame, run: WalkRun, part: Callable[[Column], Column]) -> DataFrame:
    """Share of partitions and of walker steps by policy and level."""
    steps = run.steps.where("step > 0").groupBy(part(F.col("src")).alias("vp_id")).agg(F.count("*").alias("steps"))
    rows = vps.join(steps, "vp_id", "left").groupBy("policy", "level").agg(F.count("*").alias("vps"), F.coalesce(F.sum("steps"), F.lit(0)).alias("steps"))
    total = W.partitionBy()
    return rows.select("policy", "level", "vps", "steps", F.round(100 * F.col("vps") / F.sum("vps").over(total), 6).alias("vp_pct"), F.round(100 * F.col("steps") / F.sum("steps").over(total), 6).alias("step_pct"))


def chi2_transitions(run: WalkRun, og: OrderedGraph, least: int = 5) -> DataFrame:
    """For each vertex with `least` expected moves an arc: moves, degree, chi-square of its transitions against the uniform law."""
    out = run.steps.where("step > 0").groupBy("src").agg(F.count("*").alias("moves"))
    seen = run.steps.where("step > 0").groupBy("src", F.col("vid").alias("dst")).agg(F.count("*").alias("n"))
    squares = seen.groupBy("src").agg(F.sum(F.col("n") * F.col("n")).alias("sq"))
    rows = out.join(squares, "src").join(og.vertices.select(F.col("vid").alias("src"), "deg"), "src").where(F.col("moves") >= least * F.col("deg"))
    return rows.select("src", "moves", "deg", F.round(F.col("sq") * F.col("deg") / F.col("moves") - F.col("moves"), 6).alias("chi2"))


def tv_distance(run: WalkRun, exact: DataFrame) -> DataFrame:
    """Total variation between the last stops of a run and an exact law (vid, p)."""
    last = run.steps.where(F.col("step") == run.n_steps)
    total = last.count()
    seen = last.groupBy("vid").agg(F.count("*").alias("n"))
    gap = F.abs(F.coalesce("n", F.lit(0)) / max(total, 1) - F.coalesce("p", F.lit(0.0)))
    return seen.join(exact, "vid", "full").agg(F.round(F.sum(gap) / 2, 6).alias("tv"), F.lit(total).cast("long").alias("walkers"))


def bound_times(vps: DataFrame, density: int = 1000) -> DataFrame:
    """Model time of steps by policy and level, in picoseconds, at density thousandths of a walker for each arc."""
    d = model.SPARK
    cost = F.expr(f"CASE WHEN policy = 'PS' THEN {model.presample_cost_sql('n_vertices', 'n_edges', str(density), d)} ELSE {model.direct_cost_sql('n_vertices', 'n_edges', str(density), d)} END")
    walkers = F.expr(f"n_edges * {density} div 1000")
    rows = vps.select("policy", "level", walkers.alias("walkers"), (cost * walkers).alias("ps"))
    return rows.groupBy("policy", "level").agg(F.sum("walkers").cast("long").alias("walkers"), F.sum("ps").cast("long").alias("model_ps"))


def bytes_per_step(vps: DataFrame) -> DataFrame:
    """Modelled bytes a step: walker state in and out, and one line or one target at the partition's level."""
    line = F.when(F.col("level") == "DRAM", model.LINE).otherwise(model.TARGET)
    rows = vps.select((F.col("n_edges") * (8 + line + F.when(F.col("policy") == "PS", 2 * model.TARGET).otherwise(0))).alias("b"), "n_edges")
    return rows.agg(F.round(F.sum("b") / F.sum("n_edges"), 6).alias("bytes_per_step"))


def io_demand(csr_bytes: int, steps: int, seconds: float) -> float:
    """Bytes a second when the graph is read anew each step."""
    return csr_bytes * steps / seconds


def state_bytes(walkers: int, second_order: bool = False) -> dict[str, int]:
    """Bytes of walker state with ids in rows and with ids implied by the place."""
    extra = 8 * second_order
    return {"explicit": walkers * (16 + extra), "implicit": walkers * (8 + extra)}


@dataclass
class Timing:
    """Wall seconds of a run, and its nanoseconds a walker step: by the wall and by the cores' time."""

    seconds: float
    steps: int
    cores: int

    @property
    def wall_ns(self) -> float:
        return self.seconds * 1e9 / max(self.steps, 1)

    @property
    def core_ns(self) -> float:
        return self.wall_ns * self.cores


def timed(run: Callable[[], int], cores: int, repeats: int = 3) -> Timing:
    """The mean of several runs after one to warm up; run returns its walker steps."""
    steps, spent = run(), []
    for _ in range(repeats):
        began = time.perf_counter()
        steps = run()
        spent.append(time.perf_counter() - began)
    return Timing(sum(spent) / len(spent), steps, cores)


class CacheSimulator:
    """Levels of least-recently-used lines; the second and third are exclusive. Modelled, never measured."""

    def __init__(self, capacities: tuple[int, ...] = model.CAPACITY[:3], line: int = model.LINE) -> None:
        self.lines = [OrderedDict() for _ in capacities]
        self.sizes, self.line = [c // line for c in capacities], line
        self.hits, self.misses = [0] * len(capacities), [0] * len(capacities)

    def access(self, address: int) -> None:
        key = address // self.line
        for i, level in enumerate(self.lines):
            if key in level:
                self.hits[i] += 1
                if i == 2:
                    del level[key]
                break
            self.misses[i] += 1
        self._put(0, key)

    def _put(self, i: int, key: int) -> None:
        if i == 0 and len(self.lines) > 1:
            self._fill(1, key)
        self._fill(0, key)

    def _fill(self, i: int, key: int) -> None:
        level = self.lines[i]
        level[key] = None
        level.move_to_end(key)
        if len(level) > self.sizes[i]:
            old, _ = level.popitem(last=False)
            if i == 1 and len(self.lines) > 2:
                self._fill(2, old)

    def run(self, addresses: np.ndarray) -> CacheSimulator:
        for a in addresses.tolist():
            self.access(a)
        return self


def walk_trace(offsets: np.ndarray, stops: np.ndarray, by_walker: bool, seed: int = 1) -> np.ndarray:
    """Addresses that a run of portable draws reads: walker state, the offset and the target of the slot that was drawn; walker
    after walker, or step after step by vertex. Walkers are numbered from 0.
    """
    steps, n = stops.shape
    base = 8 * (len(offsets) + n)
    out = []
    draws = [mix32(np.arange(n), np.full(n, k + 1), seed) for k in range(steps - 1)]
    order = [(k, w) for w in range(n) for k in range(steps - 1)] if by_walker else [(k, w) for k in range(steps - 1) for w in np.argsort(stops[k], kind="stable")]
    for k, w in order:
        v, to = int(stops[k, w]), int(stops[k + 1, w])
        if v < 0 or to < 0:
            continue
        degree = int(offsets[v + 1] - offsets[v])
        out += [8 * w, 8 * (n + v), base + 4 * (int(offsets[v]) + (int(draws[k][w]) * degree >> 32))]
    return np.array(out, np.int64)


def memory_profile(og: OrderedGraph, n_steps: int = 3, capacities: tuple[int, ...] = (1 << 10, 1 << 13, 1 << 16)) -> DataFrame:
    """For the walker-at-a-time order and for the order by vertex, per step: hits and misses of each simulated level, the time
    bound by it at published latencies (chased by walkers, random by vertices) with its share, and bytes that come from memory.

    One walker a vertex. Capacities stand in the same relation to a small graph as a real machine's to a large one. The
    simulator runs on the driver, so the graph is checked for size.
    """
    from walkbatch.operators import kernels

    csr = kernels.collect_csr(og)
    ids = np.arange(og.n_vertices)
    stops = kernels.run_csr(csr, ids, ids, n_steps)
    moves, rows = max(1, int((stops[1:] >= 0).sum())), []
    for order, by_walker, latency in (("walker at a time", True, model.CHASE), ("by vertex", False, model.RANDOM)):
        sim = CacheSimulator(capacities).run(walk_trace(csr.offsets, stops, by_walker))
        served = [*sim.hits, sim.misses[-1]]
        bound = [n * t / 1000 / moves for n, t in zip(served, latency, strict=False)]
        for i, level in enumerate(model.LEVELS[:4]):
            misses = sim.misses[i] if i < 3 else 0
            rows.append((order, level, served[i] / moves, misses / moves, bound[i], 100 * bound[i] / max(sum(bound), 1e-9), model.LINE * sim.misses[-1] / moves))
    return og.vertices.sparkSession.createDataFrame(rows, "order string, level string, hits double, misses double, bound_ns double, bound_pct double, memory_bytes double")


def ps_share(run: WalkRun, presamples: Column) -> DataFrame:
    """Percent of moves from vertices (column src) that pre-sample."""
    return run.steps.where("step > 0").agg(F.round(100 * F.count_if(presamples) / F.count("*"), 6).alias("ps_pct"))


def aligned_footprint(walkers: DataFrame, part: Callable[[Column], Column], state: int = 8) -> DataFrame:
    """Partitions with walkers, bytes of their state, and bytes where each partition's chunk fills whole cache lines."""
    sizes = walkers.groupBy(part(F.col("vid")).alias("vp_id")).agg((F.count("*") * state).alias("b"))
    whole = F.floor((F.col("b") + model.LINE - 1) / model.LINE) * model.LINE
    return sizes.agg(F.count("*").alias("vps"), F.sum("b").alias("bytes"), F.sum(whole).cast("long").alias("aligned_bytes"))


def density_by_mode(sizes: DataFrame, memory: int, sockets: int, state: int = 4) -> DataFrame:
    """Walkers that fit, and walkers an arc, with the graph cut over all sockets (P) and with a replica on each (R).

    sizes(vertices, arcs): one row. What fits is counted as by `planner.walkers_that_fit`.
    """
    rows = sizes.withColumn("size", 4 * F.col("arcs") + 12 * F.col("vertices"))
    modes = F.explode(F.array(*(F.struct(F.lit(m).alias("mode"), F.lit(b).cast("long").alias("memory")) for m, b in (("P", sockets * memory), ("R", memory)))))
    rows = rows.select("arcs", "size", modes.alias("m")).select("arcs", F.col("m.mode").alias("mode"), F.expr(f"greatest(m.memory - 2 * size, 0L) div {2 * state}L").alias("walkers"))
    return rows.select("mode", "walkers", F.round(F.col("walkers") / F.greatest("arcs", F.lit(1)), 6).alias("density"))


def speedup(rows: list[dict], base: str, by: str = "kind", value: str = "wall_ns_per_step") -> list[dict]:
    """Rows of one measure with how many times less it is than the base's of the same graph."""
    slow = {r["graph"]: r[value] for r in rows if r[by] == base}
    return [r | {"speedup": round(slow[r["graph"]] / r[value], 2)} for r in rows if r["graph"] in slow]
