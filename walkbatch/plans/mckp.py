"""The multiple-choice knapsack: one item of each class, least cost within a weight limit."""

from __future__ import annotations

from itertools import product

import numpy as np

Item = tuple[int, int]  # cost, weight


def solve_mckp(classes: list[list[Item]], limit: int, least_weight: int = 0) -> tuple[int, list[int]]:
    """Least cost and the chosen item of each class by dynamic programming over classes and weights.

    Ties take the lower weight, then the earlier item. Weights may be negative down to least_weight in total. Raises where no
    choice fits.
    """
    span, none = limit - least_weight + 1, np.iinfo(np.int64).max // 4
    best = np.full(span, none, np.int64)
    best[-least_weight] = 0
    choices = []
    for items in classes:
        after, chosen = np.full(span, none, np.int64), np.full(span, -1, np.int32)
        for k, (cost, weight) in enumerate(items):
            low, high = max(0, weight), min(span, span + weight)
            if low >= high:
                continue
            moved = np.full(span, none, np.int64)
            moved[low:high] = best[low - weight : high - weight] + cost
            better = (moved < after) & (moved < none)
            after[better], chosen[better] = moved[better], k
        best = after
        choices.append(chosen)
    at = int(np.argmin(best))
    if best[at] >= none:
        raise ValueError("no choice of items meets the weight limit")
    cost, picks = int(best[at]), []
    for items, chosen in zip(reversed(classes), reversed(choices), strict=True):
        k = int(chosen[at])
        picks.append(k)
        at -= items[k][1]
    return cost, picks[::-1]


def brute_force(classes: list[list[Item]], limit: int) -> int:
    """Least cost over all combinations, for small instances."""
    fits = [sum(c for c, _ in pick) for pick in product(*classes) if sum(w for _, w in pick) <= limit]
    if not fits:
        raise ValueError("no choice of items meets the weight limit")
    return min(fits)


def lower_bound(classes: list[list[Item]], limit: int, rounds: int = 60) -> float:
    """A Lagrangian bound from below: the best over penalties of weight."""
    low, high, best = 0.0, float(max(c for items in classes for c, _ in items) + 1), -np.inf
    for _ in range(rounds):
        mid = (low + high) / 2
        picks = [min(items, key=lambda x: (x[0] + mid * x[1], x[1])) for items in classes]
        weight = sum(w for _, w in picks)
        best = max(best, sum(c + mid * w for c, w in picks) - mid * limit)
        low, high = (mid, high) if weight > limit else (low, mid)
    return best


def mckp_sql(items: str, limit: int) -> str:
    """Recursive CTE dp(class, weight, cost) over a relation items(class, cost, weight) numbered from 0."""
    return f"""dp(class, weight, cost) AS (SELECT -1::BIGINT, 0::BIGINT, 0::BIGINT UNION ALL
  SELECT dp.class + 1, dp.weight + i.weight, min(dp.cost + i.cost)::BIGINT FROM dp JOIN {items} i ON i.class = dp.class + 1
  WHERE dp.weight + i.weight <= {limit} GROUP BY dp.class + 1, dp.weight + i.weight)"""
