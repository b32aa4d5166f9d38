"""The walkers that the engine is compared with: step-synchronous, run-until-emigrate, block-staged, path at once; and the exact law."""

from __future__ import annotations

import mmap
import os
import tempfile
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.functions.rng import below, mix32, with_mix32
from walkbatch.operators import kernels
from walkbatch.operators.kernels import STEPS, Csr, _long_form, pid_of_arcs, shared_csr
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.operators.planned import Block
from walkbatch.operators.second_order import SecondOrder
from walkbatch.operators.walk import WalkRun
from walkbatch.sources.tables import StepTable, cut

#: Walkers that one task takes over a graph on file, at most.
WALKERS = 1 << 22


def adjacency_rows(og: OrderedGraph) -> DataFrame:
    """(src, nbr): a row for each vertex with arcs, made once."""
    if "adjacency" not in og.made:
        og.made["adjacency"] = cut(og.edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("nbr")))
    return og.made["adjacency"]


def step_synchronous(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1) -> WalkRun:
    """Every walker takes one arc anywhere in the graph a round: whole adjacency rows meet the walkers of each vertex."""
    adjacency = adjacency_rows(og)
    table = StepTable(og.vertices.sparkSession)
    now = table.add(start.select("wid", F.lit(None).cast("long").alias("src"), "vid"), 0)
    for step in range(1, n_steps + 1):
        rows = with_mix32(now.select("wid", F.col("vid").alias("src")), "h", F.col("wid"), F.lit(step), seed).join(adjacency, "src")
        slot = below(F.col("h"), F.size("nbr").cast("long"))
        now = table.add(rows.select("wid", "src", F.get("nbr", slot.cast("int")).alias("vid")), step)
    return WalkRun(table.all(), n_steps)


def step_synchronous_second_order(og: OrderedGraph, start: DataFrame, n_steps: int, law: SecondOrder = SecondOrder(), seed: int = 1) -> WalkRun:
    """The same for second-order walks: the adjacency rows of a walker's vertex and of the one before both come to it."""
    adjacency = adjacency_rows(og)
    before = adjacency.select(F.col("src").alias("prev"), F.col("nbr").alias("near"))
    table = StepTable(og.vertices.sparkSession)
    now = table.add(start.select("wid", F.lit(None).cast("long").alias("src"), "vid"), 0)
    for step in range(1, n_steps + 1):
        rows = with_mix32(now.select("wid", F.col("vid").alias("src"), F.col("src").alias("prev")), "h", F.col("wid"), F.lit(step), seed)
        rows = rows.join(adjacency, "src").join(before, "prev", "left")
        weight = lambda x: F.when(F.col("prev").isNull(), 1).when(x == F.col("prev"), law.back).when(F.array_contains("near", x), law.common).otherwise(law.far).cast("long")
        rows = rows.withColumn("w", F.transform("nbr", weight))
        point = below(F.col("h"), F.aggregate("w", F.lit(0).cast("long"), lambda s, x: s + x))
        pick = F.aggregate("w", F.struct(point.alias("left"), F.lit(-1).alias("at")), lambda s, x: F.struct((s["left"] - x).alias("left"), F.when(s["left"] >= 0, s["at"] + 1).otherwise(s["at"]).alias("at")), lambda s: s["at"])
        now = table.add(rows.withColumn("at", pick).select("wid", "src", F.get("nbr", F.col("at")).alias("vid")), step)
    return WalkRun(table.all(), n_steps)


def run_until_emigrate(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, parts: int = 4) -> WalkRun:
    """A task moves a walker on while it stays in the task's part of the graph; only emigrants are exchanged, until all end."""
    arcs = cut(og.slots.select(pid_of_arcs(og, parts, F.col("src")).alias("pid"), "src", "dst"))

    kernel = local_moves(n_steps, seed)
    begin = start.select("wid", F.lit(0).alias("step"), F.lit(None).cast("long").alias("src"), "vid")
    now, out = begin.where(F.lit(n_steps > 0)), [begin]
    while True:
        here = now.select("wid", "vid", "step", pid_of_arcs(og, parts, F.col("vid")).alias("pid")).groupBy("pid")
        moved = cut(here.cogroup(arcs.groupBy("pid")).applyInArrow(kernel, STEPS))
        if moved.isEmpty():
            break
        out.append(moved)
        last = moved.groupBy("wid").agg(F.max_by(F.struct("vid", "step"), "step").alias("l"))
        now = last.select("wid", "l.vid", "l.step").where(F.col("step") < n_steps)
    steps = out[0]
    for more in out[1:]:
        steps = steps.unionByName(more)
    return WalkRun(steps, n_steps)


def local_moves(n_steps: int, seed: int):
    """Moves of walkers(wid, vid, step) over the arcs of a run of vertices, until each leaves it or ends."""

    def kernel(walkers: pa.Table, edges: pa.Table) -> pa.Table:
        src, dst = edges["src"].to_numpy(), edges["dst"].to_numpy()
        wid, vid, at = (walkers[c].to_numpy() for c in ("wid", "vid", "step"))
        found: list[list[np.ndarray]] = [[], [], [], []]
        if len(src) and len(wid):
            low, high = int(src.min()), int(src.max())
            csr = Csr.build(src - low, dst, high - low + 1)
            while len(wid):
                inside = (vid >= low) & (vid <= high) & (at < n_steps)
                wid, vid, at = wid[inside], vid[inside], at[inside] + 1
                base, deg = csr.locate(vid - low)
                to = csr.targets[np.minimum(base + ((mix32(wid, at, seed) * deg.astype(np.uint64)) >> np.uint64(32)).astype(np.int64), len(csr.targets) - 1)].astype(np.int64)
                has = deg > 0
                wid, at, vid, to = wid[has], at[has], vid[has], to[has]
                for c, x in zip(found, (wid, at.astype(np.int32), vid, to), strict=True):
                    c.append(x)
                vid = to
        kinds = (np.int64, np.int32, np.int64, np.int64)
        return pa.table({n: np.concatenate([np.empty(0, k), *c]) for n, c, k in zip(("wid", "step", "src", "vid"), found, kinds, strict=True)})

    return kernel


def block_staged(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, parts: int = 4) -> WalkRun:
    """The out-of-core walker: arcs stay on disk in blocks, and a round loads one, that with the most walkers, and moves those
    until they leave it. As many rounds as blocks are loaded; nothing else of the graph is read.
    """
    disk = cut(og.slots.select(pid_of_arcs(og, parts, F.col("src")).alias("pid"), "src", "dst"), "pid")
    at = lambda rows: rows.select("wid", "vid", "step", pid_of_arcs(og, parts, F.col("vid")).alias("pid"))
    first = cut(start.select("wid", F.lit(0).alias("step"), F.lit(None).cast("long").alias("src"), "vid"))
    steps, now = first, cut(at(first).where(F.lit(n_steps > 0)))
    while most := now.groupBy("pid").count().orderBy(F.desc("count"), "pid").first():
        pid = most["pid"]
        here, rest = now.where(F.col("pid") == pid), now.where(F.col("pid") != pid)
        moved = cut(here.groupBy("pid").cogroup(disk.where(F.col("pid") == pid).groupBy("pid")).applyInArrow(local_moves(n_steps, seed), STEPS))
        steps = steps.unionByName(moved)
        last = moved.groupBy("wid").agg(F.max_by(F.struct("vid", "step"), "step").alias("l")).select("wid", "l.vid", "l.step")
        now = cut(rest.unionByName(at(last).where((F.col("step") < n_steps) & (F.col("pid") != pid))))
    return WalkRun(steps, n_steps)


def path_at_once(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1) -> WalkRun:
    """A walker's whole path before the next one's: one dependent read after another, anywhere in the graph.

    The graph is a broadcast, or a file of each task's own where it is too large for replicas in memory.
    """
    if kernels.csr_bytes(og) > kernels.SHARED_BYTES:
        return path_at_once_on_file(og, start, n_steps, seed)
    shared = shared_csr(og)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        csr = shared.value
        for batch in batches:
            wid, vid = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            yield from _long_form(whole_paths(csr.offsets[:-1], csr.offsets[1:], csr.targets, wid, vid, n_steps, seed), wid)

    return WalkRun(start.select("wid", "vid").mapInArrow(run, STEPS), n_steps)


def whole_paths(begin: np.ndarray, end: np.ndarray, targets: np.ndarray, wid: np.ndarray, vid: np.ndarray, n_steps: int, seed: int = 1) -> np.ndarray:
    """(n_steps + 1, walkers) stops, -1 after a sink; neighbours of v at targets[begin[v] : end[v]]. No walker begins before the last one ended."""
    stops = np.full((n_steps + 1, len(wid)), -1, np.int64)
    stops[0] = vid
    for i, w in enumerate(wid):
        h, v = mix32(np.full(n_steps, w), np.arange(1, n_steps + 1), seed), int(vid[i])
        for k in range(n_steps):
            low, high = int(begin[v]), int(end[v])
            if low == high:
                break
            v = int(targets[low + (int(h[k]) * (high - low) >> 32)])
            stops[k + 1, i] = v
    return stops


def path_at_once_on_file(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1) -> WalkRun:
    """The same over a graph of any size: a task copies all blocks of arcs to a file that it maps, and walks its walkers there.

    Blocks come from the shared folder, never by the driver, and one at a time. There are as many tasks as run at once, or more
    for over WALKERS walkers each, which are one row a task.
    """
    spark, n, m = og.vertices.sparkSession, og.n_vertices, og.n_edges
    kind = np.dtype(np.uint32 if n < 1 << 32 else np.int64)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if rows := [b for b in batches if len(b)]:
            yield pa.RecordBatch.from_pydict({c: pa.array([np.concatenate([b[c].to_numpy() for b in rows]).tobytes()], pa.binary()) for c in ("wid", "vid")})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wid = vid = np.empty(0, np.int64)
        with task_file(16 * n + kind.itemsize * m) as mapped:
            bounds, targets, filled = np.ndarray((2, n), np.int64, mapped), np.ndarray(m, kind, mapped, 16 * n), 0
            for batch in batches:
                for block, w, v in zip(*(batch[c] for c in ("block", "wid", "vid")), strict=True):
                    if block.is_valid:
                        filled = place(Block.from_bytes(block.as_buffer()), bounds, targets, filled)
                    else:
                        wid, vid = (np.frombuffer(x.as_py(), np.int64) for x in (w, v))
            for low in range(0, len(wid), 1 << 14):
                ids = wid[low : low + (1 << 14)]
                yield from _long_form(whole_paths(*bounds, targets, ids, vid[low : low + (1 << 14)], n_steps, seed), ids)

    blocks = kernels.arc_blocks(og, kernels.even_parts(og))[0].select("block")
    blocks = blocks.unionAll(spark.range(1).select(F.lit(None).cast("binary").alias("block"))).coalesce(1)
    tasks = max(spark.sparkContext.defaultParallelism, -(-start.count() // WALKERS))
    walkers = start.select("wid", "vid").repartition(tasks, "wid").mapInArrow(pack, "wid binary, vid binary")
    mine = lambda c: F.when(F.col("block").isNull(), F.col(c)).alias(c)
    rows = blocks.hint("shuffle_replicate_nl").crossJoin(walkers).select("block", mine("wid"), mine("vid"))
    with arrow_bytes(spark, 1 << 20):
        return WalkRun(cut(rows.mapInArrow(run, STEPS)), n_steps)


@contextmanager
def arrow_bytes(spark: SparkSession, size: int) -> Iterator[None]:
    """Batches that go to Python meanwhile end at `size` bytes, so a larger row is one of its own."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(size))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def place(block: Block, bounds: np.ndarray, targets: np.ndarray, filled: int) -> int:
    """Put a block's targets after those that are there, and where each of its vertices begins and ends; the new length."""
    offsets = block.offsets if block.degree < 0 else np.arange(block.n + 1) * block.degree
    here = slice(block.first, block.first + block.n)
    bounds[0, here], bounds[1, here] = filled + offsets[:-1], filled + offsets[1:]
    targets[filled : filled + len(block.targets)] = block.targets
    return filled + len(block.targets)


@contextmanager
def task_file(size: int) -> Iterator[mmap.mmap]:
    """Zeros of a file without a name in Spark's scratch folder, which goes with the task."""
    folders = [f for f in os.environ.get("SPARK_LOCAL_DIRS", "").split(",") if os.path.isdir(f)]
    with tempfile.TemporaryFile(dir=folders[os.getpid() % len(folders)] if folders else None) as file:
        file.truncate(max(1, size))
        yield mmap.mmap(file.fileno(), max(1, size))


def exact_distribution(og: OrderedGraph, start: DataFrame, n_steps: int) -> DataFrame:
    """(vid, p): the law of the vertex after n_steps from start(vid, p), by repeated join and sum."""
    now = start
    arcs = og.edges.join(og.vertices.select(F.col("vid").alias("src"), "deg"), "src").select("src", "dst", "deg")
    for _ in range(n_steps):
        now = now.withColumnRenamed("vid", "src").join(arcs, "src").groupBy(F.col("dst").alias("vid")).agg(F.sum(F.col("p") / F.col("deg")).alias("p"))
    return now
