"""The machine and what a step costs on it: load latencies, working sets and access counts, in whole picoseconds.

A deterministic stand-in for a measured profile. One text serves Spark and DuckDB, so plans are the same in both.
"""

from __future__ import annotations

from dataclasses import dataclass

# Published load latencies in picoseconds by level (sequential, random, pointer chase) and capacities in bytes.
LEVELS = ("L1", "L2", "L3", "DRAM", "REMOTE")
SEQUENTIAL = (420, 410, 440, 760, 1510)
RANDOM = (770, 950, 2600, 18350, 24350)
CHASE = (1690, 5260, 19260, 116900, 194260)
CAPACITY = (32 << 10, 1 << 20, 20709376, 1 << 62, 1 << 62)

LINE, TARGET, POINTER = 64, 4, 8


@dataclass(frozen=True)
class Dialect:
    div: str


SPARK, DUCK = Dialect("div"), Dialect("//")


def level_sql(size: str) -> str:
    return "CASE " + " ".join(f"WHEN {size} <= {c} THEN '{n}'" for n, c in zip(LEVELS[:3], CAPACITY[:3], strict=True)) + " ELSE 'DRAM' END"


def latency_sql(size: str, by_level: tuple[int, ...]) -> str:
    return "CASE " + " ".join(f"WHEN {size} <= {c} THEN {t}" for c, t in zip(CAPACITY[:3], by_level, strict=False)) + f" ELSE {by_level[3]} END"


def direct_set_sql(n: str, e: str, layout: str = "csr") -> str:
    """Bytes that direct sampling reads at random: all arcs of the partition, and offsets unless degrees are regular."""
    return f"({TARGET} * {e}{f' + {POINTER} * {n}' if layout == 'csr' else ''})"


def buffer_set_sql(n: str) -> str:
    """Bytes that drawing from buffers keeps: a pointer and an active line for each vertex."""
    return f"({POINTER + LINE} * {n})"


def direct_cost_sql(n: str, e: str, density: str, d: Dialect, layout: str = "csr") -> str:
    """Picoseconds a step: walker state in and out, a random read (and one of the offset), and a share of loading the arcs.

    density is in thousandths of a walker per arc.
    """
    reads = 2 if layout == "csr" else 1
    return f"({2 * SEQUENTIAL[3]} + {reads} * ({latency_sql(direct_set_sql(n, e, layout), RANDOM)}) + ({SEQUENTIAL[3] * 1000}) {d.div} (16 * greatest({density}, 1)))"


def presample_cost_sql(n: str, e: str, density: str, d: Dialect) -> str:
    """Picoseconds a step: state; a random read within one adjacency and a sequential write to make the sample; a seek to the
    vertex's buffer and a sequential read, which pays a whole line where few walkers share it."""
    degree = f"greatest(({e}) {d.div} greatest({n}, 1), 1)"
    sharing = f"least(16, greatest(1, 16000 {d.div} greatest({density} * {degree}, 1)))"
    return f"({2 * SEQUENTIAL[3]} + ({latency_sql(f'({TARGET} * {degree})', RANDOM)}) + {SEQUENTIAL[3]} + ({latency_sql(buffer_set_sql(n), RANDOM)}) + {sharing} * ({latency_sql(buffer_set_sql(n), SEQUENTIAL)}))"


def level_of(size: int) -> int:
    return next(i for i, c in enumerate(CAPACITY) if size <= c)


def direct_cost(n: int, e: int, density: int, layout: str = "csr") -> int:
    size = TARGET * e + (POINTER * n if layout == "csr" else 0)
    return 2 * SEQUENTIAL[3] + (2 if layout == "csr" else 1) * RANDOM[level_of(size)] + SEQUENTIAL[3] * 1000 // (16 * max(density, 1))


def presample_cost(n: int, e: int, density: int) -> int:
    degree, hot = max(e // max(n, 1), 1), level_of((POINTER + LINE) * n)
    sharing = min(16, max(1, 16000 // max(density * degree, 1)))
    return 2 * SEQUENTIAL[3] + RANDOM[level_of(TARGET * degree)] + SEQUENTIAL[3] + RANDOM[hot] + sharing * SEQUENTIAL[hot]


#: Cost of another level of shuffle: two scans in and two out of walkers that fit the second level.
INNER_SHUFFLE = 4 * SEQUENTIAL[1]
