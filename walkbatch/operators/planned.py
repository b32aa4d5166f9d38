"""Walks that follow a plan: arcs lie in blocks, one for each partition of vertices, and each partition samples by its policy.

A block is one row with the targets of its vertices in compressed form, made once and kept in buckets of its partition, so a
step exchanges walkers alone. Partitions whose vertices have one degree keep no offsets, and need no draw at degree 1 and one
bit of it at degree 2. Partitions that pre-sample keep buffers of as many samples as a vertex has arcs: walkers take them in
the order of their ids, a vertex is refilled when its samples are used up, and what is left stays for later steps.
"""

from __future__ import annotations

import struct
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkbatch.functions.rng import Twister, XorShiftStar, mix32
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.operators.walk import PRESAMPLE_SEED, WalkRun
from walkbatch.plans.planner import WalkPlan, vp_of
from walkbatch.sources.tables import StepTable, cut_bucketed

HEAD = "<qqqq"
MOVES = "part long, wid long, src long, vid long, buffers binary"


@dataclass
class Block:
    """Targets of `n` vertices from `first` on. `degree` is that of all of them, or -1, and then `offsets` says where each begins."""

    first: int
    n: int
    degree: int
    presamples: bool
    offsets: np.ndarray
    targets: np.ndarray

    @classmethod
    def build(cls, src: np.ndarray, dst: np.ndarray, presamples: bool) -> Block:
        order = np.lexsort((dst, src))
        first = int(src.min())
        counts = np.bincount(src - first)
        even = (counts == counts[0]).all()
        offsets = np.empty(0, np.int64) if even else np.concatenate((np.zeros(1, np.int64), np.cumsum(counts)))
        return cls(first, len(counts), int(counts[0]) if even else -1, presamples, offsets, dst[order].astype(np.int64))

    def to_bytes(self) -> bytes:
        return struct.pack(HEAD, self.first, self.n, self.degree, self.presamples) + self.offsets.astype("<i8").tobytes() + self.targets.astype("<i8").tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> Block:
        first, n, degree, presamples = struct.unpack_from(HEAD, data)
        numbers = np.frombuffer(data, "<i8", offset=struct.calcsize(HEAD))
        split = n + 1 if degree < 0 else 0
        return cls(first, n, degree, bool(presamples), numbers[:split], numbers[split:])

    def locate(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First place and degree of each vertex."""
        at = v - self.first
        if self.degree >= 0:
            return at * self.degree, np.full(len(v), self.degree)
        return self.offsets[at], self.offsets[at + 1] - self.offsets[at]

    def direct(self, wid: np.ndarray, v: np.ndarray, step: int, seed: int, rng: str = "mix") -> np.ndarray:
        """Next stops, -1 at vertices without arcs. For the twister walkers are in order of their ids, so retries draw alike."""
        base, deg = self.locate(v)
        if self.degree == 1:
            return self.targets[base]
        if rng == "mix":
            h = mix32(wid, np.full(len(wid), step), seed)
        elif rng == "twister":
            h = Twister([seed, step, self.first], len(wid)).draws()
        else:
            stream = XorShiftStar(seed, len(wid), wid)
            h = [stream.draws() for _ in range(step)][-1]
        slot = h >> np.uint64(31) if self.degree == 2 else (h * deg.astype(np.uint64)) >> np.uint64(32)
        out = np.full(len(v), -1, np.int64)
        has = deg > 0
        out[has] = self.targets[base[has] + slot[has].astype(np.int64)]
        return out


@dataclass
class Buffers:
    """Samples of a block's vertices: used[v] counts those taken so far, and samples hold each vertex's last refill."""

    used: np.ndarray
    samples: np.ndarray

    @classmethod
    def empty(cls, block: Block) -> Buffers:
        return cls(np.zeros(block.n, np.int64), np.full(len(block.targets), -1, np.int64))

    def to_bytes(self) -> bytes:
        return self.used.astype("<i8").tobytes() + self.samples.astype("<i8").tobytes()

    @classmethod
    def from_bytes(cls, data: bytes, block: Block) -> Buffers:
        numbers = np.frombuffer(data, "<i8").copy()
        return cls(numbers[: block.n], numbers[block.n :])

    def take(self, block: Block, v: np.ndarray, seed: int = PRESAMPLE_SEED) -> np.ndarray:
        """Next stops of walkers that are sorted by vertex; -1 at vertices without arcs.

        Refills are made for all vertices that need them at once: a vertex's new samples lie side by side, then the walkers
        read the old ones and these in order, and the last refill becomes the buffer.
        """
        out = np.full(len(v), -1, np.int64)
        here, start, count = np.unique(v, return_index=True, return_counts=True)
        base, deg = block.locate(here)
        live = deg > 0
        here, start, count, base, deg = (x[live] for x in (here, start, count, base, deg))
        if not len(here):
            return out
        at = here - block.first
        used = self.used[at]
        filled, needed = -(-used // deg) * deg, -(-(used + count) // deg) * deg
        new = needed - filled
        ends = np.cumsum(new)
        group = np.repeat(np.arange(len(here)), new)
        ordinal = filled[group] + np.arange(len(group)) - (ends - new)[group]
        h = mix32(here[group], ordinal, seed)
        made = block.targets[base[group] + ((h * deg[group].astype(np.uint64)) >> np.uint64(32)).astype(np.int64)]
        mine = np.repeat(np.arange(len(here)), count)
        walker = np.repeat(start, count) + np.arange(len(mine)) - np.repeat(np.cumsum(count) - count, count)
        take = used[mine] + walker - start[mine]
        old = take < filled[mine]
        values = np.empty(len(mine), np.int64)
        values[old] = self.samples[base[mine[old]] + take[old] % deg[mine[old]]]
        fresh = ~old
        values[fresh] = made[(ends - new)[mine[fresh]] + take[fresh] - filled[mine[fresh]]]
        out[walker] = values
        last = ordinal >= needed[group] - deg[group]
        self.samples[base[group[last]] + ordinal[last] % deg[group[last]]] = made[last]
        self.used[at] = used + count
        return out


def graph_blocks(og: OrderedGraph, key: object, part: Callable[[Column], Column], presamples: Column | None = None) -> DataFrame:
    """(part, block) of all arcs, made once for each graph and key, in buckets of part. presamples: a condition on part.

    A part's arcs must fit a task: choose parts by arcs.
    """
    if ("blocks", key) not in og.made:
        def build(arcs: pa.Table) -> pa.Table:
            block = Block.build(arcs["src"].to_numpy(), arcs["dst"].to_numpy(), bool(arcs["presamples"][0].as_py()))
            return pa.table({"part": arcs["part"][:1], "block": pa.array([block.to_bytes()], pa.binary())})

        arcs = og.slots.select(part(F.col("src")).alias("part"), "src", "dst").withColumn("presamples", F.lit(False) if presamples is None else presamples)
        og.made["blocks", key] = cut_bucketed(arcs.groupBy("part").applyInArrow(build, "part long, block binary"), 1, "part")
    return og.made["blocks", key]


def _sample(step: int, seed: int, rng: str = "mix") -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Moves of a part's walkers, and the part's buffers where it pre-samples."""

    def kernel(rows: pa.Table, arcs: pa.Table) -> pa.Table:
        if not len(arcs) or not len(rows):
            return pa.table({n: pa.array([], pa.binary() if n == "buffers" else pa.int64()) for n in ("part", "wid", "src", "vid", "buffers")})
        key, block = arcs["part"][0].as_py(), Block.from_bytes(arcs["block"][0].as_py())
        is_state = rows["wid"].is_null().to_numpy()
        state = [x.as_py() for x in rows["buffers"].filter(pa.array(is_state))]
        walkers = rows.filter(pa.array(~is_state))
        wid, v = walkers["wid"].to_numpy(), walkers["vid"].to_numpy()
        inside = (v >= block.first) & (v < block.first + block.n)
        wid, v = wid[inside], v[inside]
        if block.presamples:
            buffers = Buffers.from_bytes(state[0], block) if state else Buffers.empty(block)
            order = np.lexsort((wid, v))
            wid, v = wid[order], v[order]
            to = buffers.take(block, v)
        else:
            if rng == "twister":
                order = np.argsort(wid, kind="stable")
                wid, v = wid[order], v[order]
            to = block.direct(wid, v, step, seed, rng)
        has = to >= 0
        n = int(has.sum())
        columns = [np.full(n, key), wid[has], v[has], to[has]]
        moved = pa.table({**dict(zip(("part", "wid", "src", "vid"), map(pa.array, columns), strict=True)), "buffers": pa.nulls(n, pa.binary())})
        if not block.presamples:
            return moved
        kept = pa.table({"part": pa.array([key], pa.int64()), **{c: pa.nulls(1, pa.int64()) for c in ("wid", "src", "vid")}, "buffers": pa.array([buffers.to_bytes()], pa.binary())})
        return pa.concat_tables([moved, kept])

    return kernel


def sample_step(rows: DataFrame, blocks: DataFrame, step: int, seed: int, rng: str = "mix") -> DataFrame:
    """rows(part, wid, vid, buffers), walkers and kept buffers (wid null), by their blocks."""
    return rows.groupBy("part").cogroup(blocks.groupBy("part")).applyInArrow(_sample(step, seed, rng), MOVES)


def walk_blocks(og: OrderedGraph, start: DataFrame, n_steps: int, blocks: DataFrame, part: Callable[[Column], Column], seed: int = 1, rng: str = "mix") -> WalkRun:
    """A step exchanges walkers, and the buffers of partitions that pre-sample, to their blocks; what it returns is written once."""

    table = StepTable(og.vertices.sparkSession)
    none = F.lit(None)
    now = table.add(start.select(none.cast("long").alias("part"), "wid", none.cast("long").alias("src"), "vid", none.cast("binary").alias("buffers")), 0)
    for step in range(1, n_steps + 1):
        at = F.when(F.col("wid").isNull(), F.col("part")).otherwise(part(F.col("vid")))
        now = table.add(sample_step(now.select(at.alias("part"), "wid", "vid", "buffers"), blocks, step, seed, rng), step)
    steps = table.all().where("wid is not null")
    return WalkRun(steps.select("wid", "step", "src", "vid"), n_steps)


def walk_planned(og: OrderedGraph, start: DataFrame, n_steps: int, plan: WalkPlan, seed: int = 1) -> WalkRun:
    """A walk by a plan: its partitions deal arcs and walkers, and each samples by its policy.

    Paths are those of the relational form with the same policies, for any plan. Sinks end a walk.
    """
    part = lambda c: vp_of(c, plan)
    return walk_blocks(og, start, n_steps, graph_blocks(og, plan, part, policy_of(plan, F.col("part")) == "PS"), part, seed)


def policy_of(plan: WalkPlan, vp: Column) -> Column:
    return F.get(F.array(*map(F.lit, plan.policies)), vp.cast("int"))


def presamples(plan: WalkPlan) -> Column:
    """Does vertex `vid` lie in a partition that pre-samples."""
    return policy_of(plan, vp_of(F.col("vid"), plan)) == "PS"
