"""Draws that are pure functions of their coordinates, alike in Spark, numpy and DuckDB; and generators for kernels.

mix32 keeps a 32-bit state in a 64-bit integer, so no product overflows. Beyond some 10^9 walkers use wide draws.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MASK = 0xFFFFFFFF
# Multipliers and shifts of the mixing rounds, and the factors of the seed and of the second coordinate.
ROUNDS = ((16, 0x7FEB352D), (15, 0x46CA68B5), (16, None))
SEED_FACTOR, SECOND_FACTOR = 0x2545F491, 0x3C6EF372


def _bits(c: Column) -> Column:
    return c.bitwiseAND(F.lit(MASK))


def with_mix32(df: DataFrame, name: str, first: Column, second: Column, seed: int = 1) -> DataFrame:
    """Add column `name`: mix32 of (seed, first, second), in one short projection for each round.

    A round refers to its input twice, so a filter on the draw that was pushed through all rounds would grow 64-fold. Zero
    times a row number, which is not deterministic, keeps filters above the last round.
    """
    df = df.withColumn(name, _bits(first.cast("long") + seed * SEED_FACTOR))
    for half in range(2):
        for shift, factor in ROUNDS:
            x = F.col(name)
            x = x.bitwiseXOR(F.shiftright(x, shift))
            df = df.withColumn(name, _bits(x * factor) if factor else x)
        if half == 0:
            df = df.withColumn(name, _bits(F.col(name) + _bits(second.cast("long")) * SECOND_FACTOR))
    return df.withColumn(name, F.col(name) + F.monotonically_increasing_id().bitwiseAND(F.lit(0).cast("long")))


def with_wide_draw(df: DataFrame, name: str, first: Column, second: Column, seed: int = 1) -> DataFrame:
    """32 bits of a 64-bit hash of whole coordinates: for walkers beyond 2^32."""
    return df.withColumn(name, _bits(F.xxhash64(F.lit(seed), first, second)))


def below(h: Column, n: Column) -> Column:
    """A draw in [0, n) from 32 bits."""
    return F.shiftright(h * n, 32)


def mix32(first: np.ndarray, second: np.ndarray, seed: int = 1) -> np.ndarray:
    """The same in numpy, as unsigned 64-bit integers below 2^32."""
    m = np.uint64(MASK)
    x = (np.asarray(first).astype(np.uint64) + np.uint64(seed * SEED_FACTOR)) & m
    for half in range(2):
        for shift, factor in ROUNDS:
            x = x ^ (x >> np.uint64(shift))
            if factor:
                x = (x * np.uint64(factor)) & m
        if half == 0:
            x = (x + (np.asarray(second).astype(np.uint64) & m) * np.uint64(SECOND_FACTOR)) & m
    return x


def mix32_sql(name: str, first: str, second: str, seed: int = 1) -> str:
    """The same for DuckDB: a list of select items that build on each other, the last called `name`."""
    items, at = [f"(({first})::BIGINT + {seed * SEED_FACTOR}) & {MASK} AS {name}_0"], 0
    for half in range(2):
        for shift, factor in ROUNDS:
            x = f"xor({name}_{at}, {name}_{at} >> {shift})"
            at += 1
            items.append(f"{f'({x} * {factor}) & {MASK}' if factor else x} AS {name}_{at}")
        if half == 0:
            items.append(f"({name}_{at} + (({second})::BIGINT & {MASK}) * {SECOND_FACTOR}) & {MASK} AS {name}_{at + 1}")
            at += 1
    return ", ".join(items) + f", {name}_{at} AS {name}"


class XorShiftStar:
    """A cheap generator for kernels: many streams of one 64-bit word each, advanced together.

    A stream has a number, its place where none are given: walkers by their ids draw alike in any batch.
    """

    def __init__(self, seed: int, streams: int, numbers: np.ndarray | None = None) -> None:
        numbers = np.arange(streams) if numbers is None else numbers
        self.x = ((numbers.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)) ^ np.uint64(seed | 1)
        self.x[self.x == 0] = 1

    def draws(self) -> np.ndarray:
        """32 bits for each stream."""
        x = self.x
        x ^= x >> np.uint64(12)
        x ^= x << np.uint64(25)
        x ^= x >> np.uint64(27)
        return (x * np.uint64(0x2545F4914F6CDD1D)) >> np.uint64(32)


class Twister:
    """The heavy generator of the walker-at-a-time baseline."""

    def __init__(self, seed: int | list[int], streams: int) -> None:
        self.rng, self.streams = np.random.Generator(np.random.MT19937(seed)), streams

    def draws(self) -> np.ndarray:
        return self.rng.integers(0, 1 << 32, self.streams, dtype=np.uint64)
