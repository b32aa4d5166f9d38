"""The paper's experiments on the derived graphs: each returns rows to print; `python -m walkbatch.experiments SF_DIR` runs all.

Wall time a step counts sampling and regrouping alone: graphs are ordered, collected, compressed and broadcast beforehand, in
the run that warms up. The paper's workload is 10 walkers a vertex, 80 steps, the mean of 5 runs: `overall(..., n_steps=80,
per_vertex=10, repeats=5)`. Defaults here are smaller, as the derived graphs and this machine are.
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable, Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from walkbatch.operators import baselines, kernels, measures, ordering, planned, second_order, walk
from walkbatch.operators.kernels import Regular, run_csr
from walkbatch.operators.ordering import OrderedGraph, ordered_graph
from walkbatch.plans import model, planner
from walkbatch.sources.tables import cut


def _run(run: walk.WalkRun) -> int:
    return run.steps.where("step > 0").agg(F.count("*").alias("n"), F.sum("vid")).first()[0]


def per_step(run: Callable[[], walk.WalkRun], cores: int, repeats: int = 2) -> measures.Timing:
    return measures.timed(lambda: _run(run()), cores, repeats)


FIVE = ("page_paths", "part_supplier", "customer_supplier", "copurchase", "adjacent_words")


def overall(spark: SparkSession, sf_dir: str, cores: int, n_steps: int = 20, per_vertex: int = 2, repeats: int = 1, graphs: tuple[str, ...] = FIVE) -> list[dict]:
    """First-order walks: kernel on a replica, by the chosen plan, partitioned, by slots, and the baselines; speedup over the first one."""
    rows = []
    for name in graphs:
        og = ordered_graph(spark, sf_dir, name)
        start = walk.init_by_vertex(og, per_vertex)
        plan = planner.plan_auto(og, density=1000 * per_vertex * og.n_vertices // max(og.n_edges, 1), limit=256)
        kinds = {
            "replicated": lambda: kernels.walk_replicated(og, start, n_steps),
            "planned": lambda: planned.walk_planned(og, start, n_steps, plan),
            "partitioned": lambda: kernels.walk_partitioned(og, start, n_steps),
            "slots": lambda: walk.walk(og, start, n_steps),
            "baseline_step_sync": lambda: baselines.step_synchronous(og, start, n_steps),
            "baseline_path_at_once": lambda: baselines.path_at_once(og, start, n_steps),
        }
        for kind, run in kinds.items():
            t = per_step(run, cores, repeats)
            rows.append({"graph": name, "kind": kind, "steps": t.steps, "wall_ns_per_step": round(t.wall_ns, 1), "core_ns_per_step": round(t.core_ns, 1)})
    return measures.speedup(rows, "baseline_step_sync")


def second_order_overall(spark: SparkSession, sf_dir: str, cores: int, n_steps: int = 3, repeats: int = 1, graphs: tuple[str, ...] = ("page_paths", "part_supplier")) -> list[dict]:
    """Second-order walks by rejection and by the exact form over slots, and by the walker-at-a-time baseline, whose walkers
    meet whole adjacency rows: its speedup is 1."""
    rows = []
    for name in graphs:
        og = ordered_graph(spark, sf_dir, name)
        start = walk.init_by_vertex(og)
        kinds = {
            "exact": lambda: second_order.second_order_walk(og, start, n_steps, exact=True),
            "rejection": lambda: second_order.second_order_walk(og, start, n_steps),
            "baseline_step_sync": lambda: baselines.step_synchronous_second_order(og, start, n_steps),
        }
        for kind, run in kinds.items():
            t = per_step(run, cores, repeats)
            rows.append({"graph": name, "kind": kind, "steps": t.steps, "wall_ns_per_step": round(t.wall_ns, 1)})
    return measures.speedup(rows, "baseline_step_sync")


def stage_breakdown(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("part_supplier", "copurchase"), per_vertex: int = 10) -> list[dict]:
    """Share of a planned step's time that goes to the shuffle of walkers, to sampling, and to the rest: writing and reading it.

    Three runs of one step that stop at the shuffle, after the kernel, and after the write.
    """
    def seconds(work: Callable[[], object]) -> float:
        work()
        began = time.perf_counter()
        work()
        return time.perf_counter() - began

    rows = []
    for name in graphs:
        og = ordered_graph(spark, sf_dir, name)
        start = cut(walk.init_by_vertex(og, per_vertex))
        plan = planner.plan_auto(og, limit=256)
        part = planner.vp_of(F.col("vid"), plan)
        blocks = planned.graph_blocks(og, plan, lambda c, p=plan: planner.vp_of(c, p), planned.policy_of(plan, F.col("part")) == "PS")
        moved = planned.sample_step(start.select(part.alias("part"), "wid", "vid", F.lit(None).cast("binary").alias("buffers")), blocks, 1, 1)
        shuffle = seconds(lambda s=start, p=part: s.select(p.alias("part"), "wid", "vid").repartition("part").write.format("noop").mode("overwrite").save())
        kernel = seconds(lambda m=moved: m.write.format("noop").mode("overwrite").save())
        whole = max(seconds(lambda o=og, s=start, p=plan: planned.walk_planned(o, s, 1, p).steps.count()), kernel)
        sample = max(kernel - shuffle, 0.0)
        rows.append({"graph": name, **{f"{k}_pct": round(100 * v / whole, 1) for k, v in {"shuffle": min(shuffle, kernel), "sample": sample, "other": whole - kernel}.items()}, "seconds": round(whole, 3)})
    return rows


def memory_profiles(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("copurchase", "page_paths")) -> list[dict]:
    """Simulated hits, misses and bound times by level of a graph of flat and one of steep degrees."""
    return [{"graph": name, **r.asDict()} for name in graphs for r in measures.memory_profile(ordered_graph(spark, sf_dir, name)).collect()]


def profile_cost(profile_s: float, walk_s: float) -> dict[str, float]:
    """Seconds of profiling, and their percent of a walk's."""
    return {"seconds": round(profile_s, 3), "walk_pct": round(100 * profile_s / walk_s, 2)}


def degree_table(spark: SparkSession, sf_dir: str, n_steps: int = 20) -> list[dict]:
    """Share of arcs and of visits by degree bucket, walkers starting at arcs drawn alike."""
    rows = []
    for name in ("page_paths", "part_supplier", "copurchase", "adjacent_words"):
        og = ordered_graph(spark, sf_dir, name)
        run = walk.walk(og, walk.init_by_edge(spark, og, og.n_vertices), n_steps)
        rows += [{"graph": name, **r.asDict()} for r in measures.visit_share(run, og).orderBy("bucket").collect()]
    return rows


#: Bytes of targets in a partition that fits a level; the last is eight times the third level.
LEVEL_BYTES = {"L1": 1 << 13, "L2": 1 << 18, "L3": 1 << 22, "DRAM": 8 * 20709376}


def sensitivity(degrees: tuple[int, ...] = (16, 32, 64, 128, 256, 512, 1024), levels: dict[str, int] | None = None, densities: tuple[int, ...] = (250, 1000), most: int = 1 << 20) -> list[dict]:
    """Direct and pre-sampled steps on uniform partitions by size, degree and density: measured in numpy, and modelled.

    A density gives so many walkers, but `most` at once, as a step's time does not depend on more.
    """
    rng, rows = np.random.default_rng(1), []
    for degree in degrees:
        for level, size in (levels or LEVEL_BYTES).items():
            n = max(1, size // (4 * degree))
            block = planned.Block(0, n, degree, True, np.empty(0, np.int64), rng.integers(0, n, n * degree))
            for density in densities:
                v = np.sort(rng.integers(0, n, min(most, max(1, n * degree * density // 1000))))
                wid = np.arange(len(v))
                began = time.perf_counter()
                block.direct(wid, v, 1, 1)
                direct = (time.perf_counter() - began) / len(v) * 1e9
                buffers = planned.Buffers.empty(block)
                began = time.perf_counter()
                buffers.take(block, v)
                pre = (time.perf_counter() - began) / len(v) * 1e9
                e = n * degree
                rows.append({"level": level, "n": n, "degree": degree, "density": density, "direct_ns": round(direct, 1), "presample_ns": round(pre, 1), "direct_model_ns": model.direct_cost(n, e, density) / 1000, "presample_model_ns": model.presample_cost(n, e, density) / 1000})
    return rows


def profile_machine(spark: SparkSession, path: str, degrees: tuple[int, ...] | None = None, levels: dict[str, int] | None = None) -> str:
    """The measured profile, made in one task and kept as Parquet for `plan_auto(profile=...)`: it depends on the machine alone.

    Points are as `planner.lookup_cost` wants them: every size and degree step up to the largest measured takes the nearest
    measured one. Degrees lie planner.PERCENT apart by default, up to 1024.
    """
    if degrees is None:
        degrees = tuple(sorted({int((1 + planner.PERCENT / 100) ** k) for k in range(142)}))
    step = lambda d: int(np.floor(np.log(max(d, 1)) / np.log(1 + planner.PERCENT / 100) + 1e-9))

    def measure(batches: Iterable[pa.RecordBatch]) -> Iterable[pa.RecordBatch]:
        for batch in batches:
            if not len(batch):
                continue
            rows = sensitivity(degrees, levels)
            sizes = range(1 + max(int(np.ceil(np.log2(r["n"]))) for r in rows))
            out = []
            for density in sorted({r["density"] for r in rows}):
                mine = [(np.log2(r["n"]), step(r["degree"]), r) for r in rows if r["density"] == density]
                at, steps = np.array([m[0] for m in mine]), np.array([m[1] for m in mine])
                for bits in sizes:
                    for s in range(max(steps) + 1):
                        r = mine[int(np.argmin(np.abs(at - bits) + np.abs(steps - s) * 0.07))][2]
                        out.append({"size_bits": bits, "degree_step": s, "density": density, "presample_ps": int(1000 * r["presample_ns"]), "direct_ps": int(1000 * r["direct_ns"])})
            yield pa.RecordBatch.from_pylist(out)

    spark.range(1).coalesce(1).mapInArrow(measure, "size_bits long, degree_step long, density long, presample_ps long, direct_ps long").write.parquet(path)
    return path


def plans(spark: SparkSession, sf_dir: str, density: int = 1000, graphs: tuple[str, ...] = ("part_supplier", "copurchase", "adjacent_words"), n_steps: int = 5) -> list[dict]:
    """Modelled cost of the chosen plan and of the others, and the time of a walk by each."""
    rows = []
    for name in graphs:
        og = ordered_graph(spark, sf_dir, name)
        for kind, make in {"auto": lambda g: planner.plan_auto(g, density, 256), "uniform PS": lambda g: planner.plan_uniform(g, "PS", 256, density), "uniform DS": lambda g: planner.plan_uniform(g, "DS", 256, density), "manual": lambda g: planner.plan_manual(g, parts=256, density=density)}.items():
            plan = make(og)
            start = walk.init_by_vertex(og)
            t = per_step(lambda o=og, s=start, p=plan: planned.walk_planned(o, s, n_steps, p), 1, 1)
            rows.append({"wall_ns_per_step": round(t.wall_ns, 1), "graph": name, "plan": kind, "model_ns_per_step": round(plan.cost_ps / max(1, og.n_edges * density // 1000) / 1000, 3), "partitions": len(plan.policies), "ps_pct": round(100 * plan.policies.count("PS") / len(plan.policies), 1)})
    return rows


def ablations(spark: SparkSession, sf_dir: str, n_steps: int = 20) -> list[dict]:
    """Regular layout against offsets, and generators, in the kernel alone."""
    rows = []
    for name in ("geography_tree", "adjacent_words"):
        csr = kernels.collect_csr(ordered_graph(spark, sf_dir, name))
        v = np.arange(len(csr.offsets) - 1)
        for kind, layout, rng in (("offsets", csr, "xorshift"), ("regular", Regular.build(csr), "xorshift"), ("twister", csr, "twister"), ("mix32", csr, "mix")):
            began = time.perf_counter()
            run_csr(layout, v, v, n_steps, rng=rng)
            rows.append({"graph": name, "kind": kind, "ns_per_step": round((time.perf_counter() - began) / (len(v) * n_steps) * 1e9, 1)})
    return rows


def replica(spark: SparkSession, og: OrderedGraph, scale: int, seed: int = 11) -> OrderedGraph:
    """A graph with `scale` times the vertices and the same distribution of degrees: half-arcs paired by hash order."""
    from pyspark.sql import Window as W

    ends = og.vertices.where("deg > 0").select((F.col("vid") * scale).alias("v"), "deg").withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(scale - 1))))
    ends = ends.select((F.col("v") + F.col("k")).alias("v"), F.explode(F.sequence(F.lit(1), F.col("deg").cast("int"))).alias("i"))
    ends = ends.withColumn("h", F.xxhash64(F.lit(seed), "v", "i")).withColumn("b", F.shiftrightunsigned("h", 52))
    mates = W.partitionBy("b").orderBy("h", "v", "i")
    pairs = ends.select("v", F.lead("v").over(mates).alias("w"), F.row_number().over(mates).alias("r")).where("r % 2 = 1 and w is not null and v <> w")
    both = pairs.select(F.col("v").alias("a"), F.col("w").alias("b")).unionAll(pairs.select(F.col("w").alias("a"), F.col("v").alias("b")))
    return ordering.order_by_degree(both.distinct().withColumn("weight", F.lit(1).cast("long")))


def growth(spark: SparkSession, sf_dir: str, cores: int, scales: tuple[int, ...] = (1, 2, 4, 8), n_steps: int = 10, graph: str = "adjacent_words") -> list[dict]:
    """Step time as the graph grows with its degrees' distribution, and as walkers grow on one graph."""
    base, rows = ordered_graph(spark, sf_dir, graph), []
    for scale in scales:
        og = replica(spark, base, scale)
        t = per_step(lambda g=og: kernels.walk_replicated(g, walk.init_by_vertex(g, 10), n_steps), cores, 1)
        rows.append({"kind": "vertices", "scale": scale, "arcs": og.n_edges, "wall_ns_per_step": round(t.wall_ns, 1)})
    for scale in scales:
        t = per_step(lambda n=scale: kernels.walk_replicated(base, walk.init_by_vertex(base, 10 * n), n_steps), cores, 1)
        rows.append({"kind": "walkers", "scale": scale, "arcs": base.n_edges, "wall_ns_per_step": round(t.wall_ns, 1)})
    return rows


def overheads(spark: SparkSession, sf_dir: str) -> dict[str, float]:
    """Seconds to order a graph, to plan it, and of the dynamic program alone."""
    from walkbatch.plans.mckp import solve_mckp
    from walkbatch.sources.graphs import arcs

    began = time.perf_counter()
    og = ordering.order_by_degree(arcs(spark, sf_dir, "part_supplier"))
    ordered = time.perf_counter()
    planner.plan_auto(og)
    planned = time.perf_counter()
    solve_mckp([[(100 - k, 1 << k) for k in range(11)] for _ in range(128)], 2048)
    return {"order_s": ordered - began, "plan_s": planned - ordered, "knapsack_s": time.perf_counter() - planned}


def headline(spark: SparkSession, sf_dir: str, cores: int) -> dict[str, float]:
    """What bench.py reports: seconds and nanoseconds a step on the words graph, of modes and baselines, the speedups, and overheads."""
    og = ordered_graph(spark, sf_dir, "adjacent_words")
    start, few = cut(walk.init_by_vertex(og, 4)), cut(walk.init_by_vertex(og))
    plan = planner.plan_auto(og, limit=256)
    as_paths = lambda df, n: (df.select(F.sum(F.hash("path"))).first(), n * 4 * og.n_vertices)[1]
    out, times = {}, {}
    for kind, run in (
        ("replicated", lambda: as_paths(kernels.paths_replicated(og, start, 80, rng="xorshift"), 80)),
        ("planned", lambda: _run(planned.walk_planned(og, few, 3, plan))),
        ("partitioned", lambda: _run(kernels.walk_partitioned(og, few, 3))),
        ("slots", lambda: _run(walk.walk(og, few, 3))),
        ("baseline_a", lambda: _run(baselines.step_synchronous(og, few, 3))),
        ("baseline_b", lambda: _run(baselines.path_at_once(og, few, 3))),
    ):
        t = times[kind] = measures.timed(run, cores, 1)
        out |= {f"{kind}_s": round(t.seconds, 3), f"{kind}_wall_ns": round(t.wall_ns, 1), f"{kind}_core_ns": round(t.core_ns, 1)}
    for kind in ("replicated", "planned", "slots"):
        out |= {f"{kind}_over_{b}": round(times[f"baseline_{b}"].wall_ns / times[kind].wall_ns, 2) for b in "ab"}
    csr = kernels.collect_csr(og)
    v = np.arange(og.n_vertices)
    began = time.perf_counter()
    run_csr(csr, v, v, 10, rng="xorshift")
    out["kernel_core_ns"] = round((time.perf_counter() - began) / (10 * len(v)) * 1e9, 1)
    cost = overheads(spark, sf_dir)
    walked = times["replicated"].seconds
    return out | {k: round(x, 3) for k, x in cost.items()} | {"prep_share_pct": round(100 * (cost["order_s"] + cost["plan_s"]) / walked, 2)}


def main(sf_dir: str, cores: int = 8) -> None:
    spark = SparkSession.builder.master(f"local[{cores}]").config("spark.sql.shuffle.partitions", str(cores)).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for title, work in {
        "Step times": lambda: overall(spark, sf_dir, cores),
        "Second order": lambda: second_order_overall(spark, sf_dir, cores),
        "Degree buckets": lambda: degree_table(spark, sf_dir),
        "Stages": lambda: stage_breakdown(spark, sf_dir),
        "Memory": lambda: memory_profiles(spark, sf_dir),
        "Sensitivity": sensitivity,
        "Plans": lambda: plans(spark, sf_dir),
        "Ablations": lambda: ablations(spark, sf_dir),
        "Growth": lambda: growth(spark, sf_dir, cores),
        "Overheads": lambda: [overheads(spark, sf_dir)],
    }.items():
        print(f"\n## {title}", flush=True)
        for row in work():
            print(row, flush=True)


if __name__ == "__main__":
    main(sys.argv[1])
