"""Kernels over compressed adjacency in numpy: vertices of one degree side by side without offsets, and modes of placement.

The graph is either replicated (small enough, by a check) and each task walks its own walkers to the end, or partitioned, and
each step brings the walkers of a partition to its arcs. Direct draws are those of the relational form, so are the paths. Walks
over a graph that is too large for replicas go over its partitions instead.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkbatch.functions.rng import Twister, XorShiftStar, mix32
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.operators.walk import WalkRun

#: Bytes of adjacency that may be collected, and that a broadcast may have: the driver and each Python worker hold it whole.
REPLICA_BYTES = 256 << 20
SHARED_BYTES = 64 << 20


@dataclass
class Csr:
    """Neighbours of vertex v at targets[offsets[v] : offsets[v + 1]], in ascending order."""

    offsets: np.ndarray
    targets: np.ndarray

    @classmethod
    def build(cls, src: np.ndarray, dst: np.ndarray, n: int) -> Csr:
        order = np.lexsort((dst, src))
        offsets = np.concatenate((np.zeros(1, np.int64), np.cumsum(np.bincount(src, minlength=n))))
        return cls(offsets, dst[order].astype(np.uint32 if n < 1 << 32 else np.int64))

    def degree(self, v: np.ndarray) -> np.ndarray:
        return self.offsets[v + 1] - self.offsets[v]

    def locate(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        low = self.offsets[v]
        return low, self.offsets[v + 1] - low


@dataclass
class Regular:
    """The same targets without an offset for each vertex: runs of equal degree, as vertices are in order of degree.

    first[r], degree[r] and base[r] describe run r; a vertex's place is base + (v - first) * degree. Runs are as many as
    distinct degrees.
    """

    first: np.ndarray
    run_degree: np.ndarray
    base: np.ndarray
    targets: np.ndarray

    @classmethod
    def build(cls, csr: Csr) -> Regular:
        deg = np.diff(csr.offsets)
        starts = np.flatnonzero(np.concatenate((np.ones(min(1, len(deg)), bool), deg[1:] != deg[:-1])))
        return cls(starts, deg[starts], csr.offsets[starts], csr.targets)

    def locate(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        run = np.searchsorted(self.first, v, side="right") - 1
        deg = self.run_degree[run]
        return self.base[run] + (v - self.first[run]) * deg, deg


def step_direct(layout: Csr | Regular, v: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Next stops for 32-bit draws h; -1 at vertices without arcs."""
    base, deg = layout.locate(v)
    slot = (h * deg.astype(np.uint64)) >> np.uint64(32)
    has = deg > 0
    out = np.full(len(v), -1, np.int64)
    out[has] = layout.targets[base[has] + slot[has].astype(np.int64)]
    return out


class PresampledBuffers:
    """Buffers of as many samples as a vertex has arcs, refilled one vertex at a time when used up; what is left stays."""

    def __init__(self, csr: Csr, rng: np.random.Generator) -> None:
        self.csr, self.rng = csr, rng
        self.buffer = np.zeros(len(csr.targets), csr.targets.dtype)
        self.used = np.diff(csr.offsets).copy()
        self.refills = 0

    def take(self, v: np.ndarray) -> np.ndarray:
        """Next stops of walkers grouped by vertex (equal neighbours in v)."""
        out = np.full(len(v), -1, np.int64)
        edges = np.flatnonzero(np.concatenate((np.ones(min(1, len(v)), bool), v[1:] != v[:-1], [True])))
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            x, at = int(v[a]), a
            low, high = int(self.csr.offsets[x]), int(self.csr.offsets[x + 1])
            deg = high - low
            while at < b and deg:
                if self.used[x] == deg:
                    self.buffer[low:high] = self.csr.targets[low + self.rng.integers(0, deg, deg)]
                    self.used[x] = 0
                    self.refills += 1
                take = min(b - at, deg - int(self.used[x]))
                out[at : at + take] = self.buffer[low + self.used[x] : low + self.used[x] + take]
                self.used[x] += take
                at += take
        return out


def run_csr(layout: Csr | Regular, start: np.ndarray, wid: np.ndarray, n_steps: int, seed: int = 1, rng: str = "mix") -> np.ndarray:
    """(n_steps + 1, walkers) stops; rng: mix (portable), xorshift or twister."""
    out = np.empty((n_steps + 1, len(start)), np.int64)
    out[0] = start
    stream = {"mix": lambda: None, "xorshift": lambda: XorShiftStar(seed, len(start), wid), "twister": lambda: Twister([seed, *wid[:1].tolist()], len(start))}[rng]()
    for step in range(1, n_steps + 1):
        h = mix32(wid, np.full(len(wid), step), seed) if stream is None else stream.draws()
        alive = out[step - 1] >= 0
        out[step] = -1
        out[step, alive] = step_direct(layout, out[step - 1, alive], h[alive])
    return out


def csr_bytes(og: OrderedGraph) -> int:
    return (4 if og.n_vertices < 1 << 32 else 8) * og.n_edges + 8 * (og.n_vertices + 1)


def even_parts(og: OrderedGraph) -> int:
    """Parts of about a million arcs, 16 at least."""
    return max(16, -(-og.n_edges // (1 << 20)))


def arc_blocks(og: OrderedGraph, parts: int) -> tuple[DataFrame, Callable[[Column], Column]]:
    """(part, block) of runs of vertices with about as many arcs each, and the part of a vertex."""
    from walkbatch.operators.planned import graph_blocks

    part = lambda c: pid_of_arcs(og, parts, c)
    return graph_blocks(og, parts, part), part


def collect_csr(og: OrderedGraph, limit: int = REPLICA_BYTES) -> Csr:
    """The whole graph on the driver, once, after a check of its size; larger graphs belong to the partitioned mode.

    It comes block by block, so beyond the result the driver holds the targets once more at most.
    """
    from walkbatch.operators.planned import Block

    size = csr_bytes(og)
    if size > limit:
        raise ValueError(f"a replica of {size} bytes is over the limit of {limit}; use the partitioned mode")
    if "csr" not in og.made:
        degree, targets = np.zeros(og.n_vertices, np.int64), []
        for row in arc_blocks(og, even_parts(og))[0].select("block").toLocalIterator():
            block = Block.from_bytes(bytes(row["block"]))
            degree[block.first : block.first + block.n] = block.degree if block.degree >= 0 else np.diff(block.offsets)
            targets.append((block.first, block.targets.astype(np.uint32 if og.n_vertices < 1 << 32 else np.int64)))
        targets = [t for _, t in sorted(targets, key=lambda x: x[0])]
        og.made["csr"] = Csr(np.concatenate((np.zeros(1, np.int64), np.cumsum(degree))), np.concatenate(targets or [np.empty(0, np.uint32)]))
    return og.made["csr"]


def shared_csr(og: OrderedGraph):
    """The graph as a broadcast, made once."""
    if "shared" not in og.made:
        og.made["shared"] = og.vertices.sparkSession.sparkContext.broadcast(collect_csr(og))
    return og.made["shared"]


def _long_form(stops: np.ndarray, wid: np.ndarray, every: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    steps, n = stops.shape
    width = max(1, every // steps)
    for low in range(0, n, width):
        part, ids = stops[:, low : low + width].T, wid[low : low + width]
        step = np.broadcast_to(np.arange(steps, dtype=np.int32), part.shape)
        src = np.concatenate((np.full((len(part), 1), -1), part[:, :-1]), axis=1)
        keep = part.ravel() >= 0
        flat = lambda x: x.ravel()[keep]
        yield pa.RecordBatch.from_arrays([pa.array(flat(np.repeat(ids[:, None], steps, axis=1))), pa.array(flat(step)), pa.array(flat(src), mask=flat(src) < 0), pa.array(flat(part))], names=["wid", "step", "src", "vid"])


STEPS = "wid long, step int, src long, vid long"


def walk_replicated(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, layout: str = "csr", rng: str = "mix") -> WalkRun:
    """Every task has the graph and walks its walkers to the end: no exchange at all.

    A graph over SHARED_BYTES is cut into parts, and the same walkers go over these.
    """
    if csr_bytes(og) > SHARED_BYTES:
        return walk_partitioned(og, start, n_steps, seed, even_parts(og), rng)
    shared = shared_csr(og)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = shared.value if layout == "csr" else Regular.build(shared.value)
        for batch in batches:
            wid, vid = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            yield from _long_form(run_csr(graph, vid, wid, n_steps, seed, rng), wid)

    return WalkRun(start.select("wid", "vid").mapInArrow(run, STEPS), n_steps)


def paths_replicated(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, layout: str = "csr", rng: str = "mix") -> DataFrame:
    """(wid, path): the same walks as one array a walker, without a row for each stop; -1 after a sink."""
    shared = shared_csr(og)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = shared.value if layout == "csr" else Regular.build(shared.value)
        for batch in batches:
            stops = run_csr(graph, batch.column(1).to_numpy(), batch.column(0).to_numpy(), n_steps, seed, rng)
            offsets = np.arange(0, stops.size + 1, n_steps + 1, dtype=np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(offsets), pa.array(stops.T.ravel()))], names=["wid", "path"])

    return start.select("wid", "vid").mapInArrow(run, "wid long, path array<long>")


def walk_partitioned(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, parts: int = 16, rng: str = "mix") -> WalkRun:
    """The graph is cut into `parts` runs of vertices with about as many arcs each; a step brings walkers to the part they are in.

    Arcs are dealt to their part once, as one block of compressed rows in buckets of the part; each step exchanges walkers
    only. A part's arcs must fit a task: choose parts by arcs.
    """
    from walkbatch.operators.planned import walk_blocks

    return walk_blocks(og, start, n_steps, *arc_blocks(og, parts), seed, rng)


def pid_of_arcs(og: OrderedGraph, parts: int, vid: Column):
    """Part of a vertex, from the cut points that give parts about equal arcs: at most `parts` numbers, as literals."""
    c = F.lit(0)
    for i, b in enumerate(part_bounds(og, parts)):
        c = F.when(vid >= b, i + 1).otherwise(c)
    return c.cast("long")


def part_bounds(og: OrderedGraph, parts: int) -> list[int]:
    if ("bounds", parts) not in og.made:
        shift = max(0, int(math.log2(max(1, og.n_vertices // 4096))))
        rows = og.vertices.groupBy(F.shiftright("vid", shift).alias("g")).agg(F.sum("deg").alias("d")).orderBy("g").collect()
        total, goal, bounds = 0, max(1, og.n_edges // parts), []
        for r in rows:
            if total >= goal * (len(bounds) + 1) and r["g"]:
                bounds.append(r["g"] << shift)
            total += r["d"]
        og.made["bounds", parts] = bounds
    return og.made["bounds", parts]
