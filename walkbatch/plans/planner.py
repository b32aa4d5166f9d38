"""Plans: groups of vertices, candidate partition sizes for each, their cost and weight, and the choice among them."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.operators.ordering import OrderedGraph, group_shift
from walkbatch.plans import model
from walkbatch.operators.walk import episodes
from walkbatch.plans.mckp import mckp_sql, solve_mckp

#: Partitions one level of shuffle can feed.
WEIGHT_LIMIT = 2048


@dataclass(frozen=True)
class WalkPlan:
    """Two short arrays: the bits of a partition's size for each group, and a policy for each partition, in vertex order."""

    group_shift: int
    shifts: tuple[int, ...]
    policies: tuple[str, ...]
    cost_ps: int = 0
    weight: int = 0

    @property
    def first_vp(self) -> list[int]:
        """Number of the first partition of each group."""
        out, n = [], 0
        for s in self.shifts:
            out.append(n)
            n += 1 << (self.group_shift - s)
        return out


def vp_of(vid: Column, plan: WalkPlan) -> Column:
    """Partition of a vertex by two shifts: array lookups on literals, without a join."""
    group = F.shiftright(vid, plan.group_shift).cast("int")
    shifts, first = F.array(*map(F.lit, plan.shifts)), F.array(*map(F.lit, plan.first_vp))
    inside = vid.bitwiseAND(F.lit((1 << plan.group_shift) - 1).cast("long"))
    powers = F.array(*(F.lit(1 << i).cast("long") for i in range(plan.group_shift + 1)))
    size = F.get(powers, F.get(shifts, group))
    return (F.get(first, group) + F.floor(inside / size)).cast("long")


def vp_sql(vid: str, plan: WalkPlan) -> str:
    shifts, first = list(plan.shifts), plan.first_vp
    group = f"(({vid}) >> {plan.group_shift})"
    return f"({first}[{group} + 1] + ((({vid}) & {(1 << plan.group_shift) - 1}) >> {shifts}[{group} + 1]))::BIGINT"


def cut_vps(og: OrderedGraph, plan: WalkPlan) -> DataFrame:
    """vp_id, first_vid, last_vid, n_vertices, n_edges, policy, level."""
    rows = og.vertices.withColumn("vp_id", vp_of(F.col("vid"), plan)).groupBy("vp_id")
    rows = rows.agg(F.min("vid").alias("first_vid"), F.max("vid").alias("last_vid"), F.count("*").alias("n_vertices"), F.sum("deg").alias("n_edges"))
    policy = F.get(F.array(*map(F.lit, plan.policies)), F.col("vp_id").cast("int"))
    size = F.when(policy == "PS", F.expr(model.buffer_set_sql("n_vertices"))).otherwise(F.expr(model.direct_set_sql("n_vertices", "n_edges")))
    return rows.select("*", policy.alias("policy"), size.alias("bytes")).select("*", F.expr(model.level_sql("bytes")).alias("level")).drop("bytes")


def vp_stats(og: OrderedGraph, shift: int, target: int) -> DataFrame:
    """Partitions of all candidate sizes: group_id, size bits, first vid, n, e. Sizes down to 1 << shift."""
    top = group_shift(og.n_vertices, target)
    sizes = F.explode(F.sequence(F.lit(min(shift, top)), F.lit(top)))
    rows = og.vertices.groupBy(F.shiftright("vid", min(shift, top)).alias("cell")).agg(F.count("*").alias("n"), F.sum("deg").alias("e"))
    rows = rows.select(F.shiftright("cell", top - min(shift, top)).alias("group_id"), "cell", "n", "e", sizes.alias("bits"))
    at = F.floor(F.col("cell") / F.pow(F.lit(2.0), F.col("bits") - min(shift, top))).cast("long")
    return rows.groupBy("group_id", "bits", at.alias("at")).agg(F.sum("n").alias("n"), F.sum("e").alias("e"))


#: Degrees of a profile's points are this many percent apart.
PERCENT = 5


def degree_step(n: Column, e: Column) -> Column:
    """The profile point of a partition's mean degree: the highest one not above it."""
    return F.floor(F.log(F.greatest(F.floor(e / n), F.lit(1)).cast("double")) / math.log(1 + PERCENT / 100) + 1e-9).cast("long")


def size_bits(n: Column) -> Column:
    return F.ceil(F.log2(n.cast("double"))).cast("long")


def model_grid(spark: SparkSession, bits: int = 40, steps: int = 500, densities: tuple[int, ...] = (250, 1000)) -> DataFrame:
    """A profile worked out by the model: size_bits, degree_step, density, presample_ps, direct_ps.

    A measured one, as `experiments.profile_machine` writes it, has the same columns.
    """
    grid = spark.range(bits + 1).withColumnRenamed("id", "size_bits").crossJoin(spark.range(steps).withColumnRenamed("id", "degree_step"))
    grid = grid.withColumn("density", F.explode(F.array(*(F.lit(x).cast("long") for x in densities)))).withColumn("n", F.expr("shiftleft(1L, cast(size_bits as int))"))
    grid = grid.withColumn("degree", F.floor(F.pow(F.lit(1 + PERCENT / 100), F.col("degree_step")))).where(F.col("degree") < 1 << 20)
    grid = grid.withColumn("e", F.col("n") * F.col("degree"))
    cost = lambda text: F.expr(f"cast({text} as bigint)")
    return grid.select("size_bits", "degree_step", "density", cost(model.presample_cost_sql("n", "e", "density", model.SPARK)).alias("presample_ps"), cost(model.direct_cost_sql("n", "e", "density", model.SPARK)).alias("direct_ps"))


def lookup_cost(parts: DataFrame, profile: DataFrame, density: int, n: str = "n_vertices", e: str = "n_edges") -> DataFrame:
    """parts with the profile's point for each: one join on equal size, degree step and the nearest density.

    Partitions beyond the profile's points take its largest ones.
    """
    points = [r["density"] for r in profile.select("density").distinct().collect()]
    nearest = min(points, key=lambda x: (abs(x - density), x))
    mine = profile.where(F.col("density") == nearest).drop("density")
    most = mine.agg(F.max("size_bits").alias("most_bits"), F.max("degree_step").alias("most_step"), F.min("size_bits").alias("least_bits"), F.min("degree_step").alias("least_step")).first()
    clip = lambda c, low, high: F.least(F.greatest(c, F.lit(low)), F.lit(high))
    rows = parts.withColumn("size_bits", clip(size_bits(F.col(n)), most["least_bits"], most["most_bits"])).withColumn("degree_step", clip(degree_step(F.col(n), F.col(e)), most["least_step"], most["most_step"]))
    return rows.join(mine, ["size_bits", "degree_step"])


def candidate_items(og: OrderedGraph, density: int = 1000, smallest: int = 0, target: int = 128, inner_weight: int = 1, profile: DataFrame | None = None) -> DataFrame:
    """group_id, bits, inner, weight, cost: a row for each size of a group's partitions, with and without an inner shuffle.

    A partition takes the cheaper policy; its cost is that of a step times its walkers, density thousandths for each arc.
    Costs are the model's, or those of a profile's points.
    """
    d = model.SPARK
    each = vp_stats(og, smallest, target)
    if profile is None:
        each = each.select("*", F.expr(f"least({model.direct_cost_sql('n', 'e', str(density), d)}, {model.presample_cost_sql('n', 'e', str(density), d)})").alias("ps"))
    else:
        each = lookup_cost(each, profile, density, "n", "e").withColumn("ps", F.least("direct_ps", "presample_ps"))
    items = each.groupBy("group_id", "bits").agg(F.count("*").alias("vps"), F.sum(F.expr(f"cast(ps * (e * {density} div 1000) as bigint)")).alias("cost"), F.sum(F.expr(f"cast(e * {density} div 1000 as bigint)")).alias("walkers"))
    inner = F.explode(F.array(F.lit(False), F.lit(True)))
    items = items.select("*", inner.alias("inner")).where(~F.col("inner") | (F.col("vps") > 1))
    weight = F.when(F.col("inner"), F.lit(inner_weight)).otherwise(F.col("vps")).cast("long")
    return items.select("group_id", F.col("bits").cast("long").alias("bits"), "inner", weight.alias("weight"), (F.col("cost") + F.when(F.col("inner"), F.col("walkers") * model.INNER_SHUFFLE).otherwise(0)).cast("long").alias("cost"))


def items_sql(shift_target: int, density: int = 1000, smallest: int = 0, n_vertices: str = "(SELECT count(*) FROM v)", inner_weight: int = 1) -> str:
    """CTEs top, cand(group_id, bits, at, n, e) and items(group_id, bits, inner_, weight, cost) over v."""
    d = model.DUCK
    return f"""top AS (SELECT min(s) AS top FROM range(40) r(s) WHERE ({n_vertices} + (1::BIGINT << s) - 1) // (1::BIGINT << s) <= {shift_target}),
cand AS (SELECT vid >> top AS group_id, b.bits, vid >> b.bits AS at, count(*)::BIGINT AS n, sum(deg)::BIGINT AS e FROM v, top, (SELECT unnest(range(least({smallest}, top), top + 1)) AS bits FROM top) b GROUP BY ALL),
priced AS (SELECT *, least({model.direct_cost_sql('n', 'e', str(density), d)}, {model.presample_cost_sql('n', 'e', str(density), d)}) AS ps, e * {density} // 1000 AS walkers FROM cand),
sized AS (SELECT group_id, bits, count(*)::BIGINT AS vps, sum(ps * walkers)::BIGINT AS cost, sum(walkers)::BIGINT AS walkers FROM priced GROUP BY ALL),
items AS (SELECT group_id, bits::BIGINT AS bits, i.inner_, (CASE WHEN i.inner_ THEN {inner_weight} ELSE vps END)::BIGINT AS weight,
  (cost + CASE WHEN i.inner_ THEN walkers * {model.INNER_SHUFFLE} ELSE 0 END)::BIGINT AS cost FROM sized, (VALUES (false), (true)) i(inner_) WHERE NOT i.inner_ OR vps > 1)"""


def plan_auto(og: OrderedGraph, density: int = 1000, limit: int = WEIGHT_LIMIT, smallest: int = 0, target: int = 128, profile: DataFrame | None = None) -> WalkPlan:
    """Groups to items to the best choice to policies. The driver sees groups times sizes, and partition sums of the choice.

    With a profile, costs and policies are those of its points; else they are the model's.
    """
    rows = sorted(candidate_items(og, density, smallest, target, profile=profile).collect(), key=lambda r: (r["group_id"], r["weight"], -r["bits"]))
    groups = sorted({r["group_id"] for r in rows})
    classes = [[r for r in rows if r["group_id"] == g] for g in groups]
    cost, picks = solve_mckp([[(r["cost"], r["weight"]) for r in c] for c in classes], limit)
    chosen = [c[k] for c, k in zip(classes, picks, strict=True)]
    return _with_policies(og, target, tuple(r["bits"] for r in chosen), density, cost, sum(r["weight"] for r in chosen), profile=profile)


def _with_policies(og: OrderedGraph, target: int, shifts: tuple[int, ...], density: int, cost: int, weight: int, force: str | None = None, manual: tuple[int, int] | None = None, profile: DataFrame | None = None) -> WalkPlan:
    top = group_shift(og.n_vertices, target)
    plan = WalkPlan(top, shifts, (), cost, weight)
    if profile is not None:
        parts = og.vertices.groupBy(vp_of(F.col("vid"), plan).alias("vp")).agg(F.count("*").alias("n"), F.sum("deg").alias("e"))
        best = {r["vp"]: "DS" if r["direct_ps"] <= r["presample_ps"] else "PS" for r in lookup_cost(parts, profile, density, "n", "e").collect()}
        return WalkPlan(top, shifts, tuple(best.get(vp, "DS") for vp in range(max(best) + 1)), cost, weight)
    stats = {r["vp"]: (r["n"], r["e"]) for r in og.vertices.groupBy(vp_of(F.col("vid"), plan).alias("vp")).agg(F.count("*").alias("n"), F.sum("deg").alias("e")).collect()}
    policies = []
    for vp in range(max(stats) + 1):
        n, e = stats.get(vp, (1, 0))
        if force:
            policies.append(force)
        elif manual:
            policies.append("PS" if e // n >= manual[0] or density < manual[1] else "DS")
        else:
            policies.append("DS" if model.direct_cost(n, e, density) <= model.presample_cost(n, e, density) else "PS")
    total = sum((model.direct_cost(n, e, density) if policies[vp] == "DS" else model.presample_cost(n, e, density)) * (e * density // 1000) for vp, (n, e) in stats.items())
    return WalkPlan(top, shifts, tuple(policies), cost or total, weight or len(stats))


def plan_uniform(og: OrderedGraph, policy: str, parts: int = WEIGHT_LIMIT, density: int = 1000, target: int = 128) -> WalkPlan:
    """Equal partitions, at most `parts`, all of one policy."""
    top = group_shift(og.n_vertices, target)
    bits = next((b for b in range(top) if -(-og.n_vertices // (1 << b)) <= parts), top)
    return _with_policies(og, target, (bits,) * -(-og.n_vertices // (1 << top)), density, 0, 0, force=policy)


def plan_manual(og: OrderedGraph, degree_cut: int = 64, density_cut: int = 250, parts: int = WEIGHT_LIMIT, density: int = 1000, target: int = 128) -> WalkPlan:
    """Equal partitions; pre-sampling at high degree or low density."""
    top = group_shift(og.n_vertices, target)
    bits = next((b for b in range(top) if -(-og.n_vertices // (1 << b)) <= parts), top)
    return _with_policies(og, target, (bits,) * -(-og.n_vertices // (1 << top)), density, 0, 0, manual=(degree_cut, density_cut))


def equal_plan_sql(parts: int, policy: str, density: int = 1000) -> str:
    """Cost and weight of a plan of equal partitions over v; policy: PS, DS or a condition on n, e and density for PS."""
    d = model.DUCK
    pre, direct = model.presample_cost_sql("n", "e", str(density), d), model.direct_cost_sql("n", "e", str(density), d)
    choice = {"PS": pre, "DS": direct}.get(policy, f"CASE WHEN {policy} THEN {pre} ELSE {direct} END")
    return f"""SELECT sum(({choice}) * (e * {density} // 1000))::BIGINT AS cost_ps, count(*)::BIGINT AS weight FROM (SELECT vid >> bits AS vp, count(*)::BIGINT AS n, sum(deg)::BIGINT AS e
  FROM v, (SELECT min(s) AS bits FROM range(40) r(s) WHERE ((SELECT count(*) FROM v) + (1::BIGINT << s) - 1) // (1::BIGINT << s) <= {parts}) GROUP BY 1)"""


def walkers_that_fit(graph_bytes: int, memory: int, n_steps: int, streaming: bool = True, state: int = 4) -> int:
    """Walkers in the memory that the graph and its buffers leave: two arrays when steps stream out, else one for each step."""
    return max(0, (memory - 2 * graph_bytes) // (state * (2 if streaming else n_steps + 1)))


__all__ = ["WalkPlan", "candidate_items", "cut_vps", "episodes", "equal_plan_sql", "items_sql", "mckp_sql", "plan_auto", "plan_manual", "plan_uniform", "vp_of", "vp_sql", "walkers_that_fit"]
