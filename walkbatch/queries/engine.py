"""Registered queries of graphs, plans, walks, baselines, measures and apps, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.functions.rng import mix32_sql, with_mix32
from walkbatch.operators import apps, baselines, kernels, measures, ordering, planned, second_order, shuffle, walk
from walkbatch.operators.ordering import OrderedGraph, bucket_sql, ordered_graph, ordered_sql
from walkbatch.operators.walk import start_sql, walk_sql
from walkbatch.plans import mckp, model, planner
from walkbatch.sources.graphs import GRAPHS, arcs, arcs_sql, vector_knn
from walkbatch.sources.tables import read_table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Steps of the walks here; walkers start one on each vertex.
STEPS = 6
SMALL = "page_paths"
MAIN = "part_supplier"
RUN_COLUMNS = ["wid", "step", "src", "vid"]


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def on(graph: str, work: Callable[[OrderedGraph], DataFrame]) -> Query:
    return lambda spark, sf_dir: work(ordered_graph(spark, sf_dir, graph))


def with_graph(graph: str, select: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{ordered_sql(graph)} {select}"


def main_run(og: OrderedGraph, n: int = STEPS, per_vertex: int = 1) -> walk.WalkRun:
    return walk.walk(og, walk.init_by_vertex(og, per_vertex), n)


def main_sql(select: str, graph: str = MAIN, n: int = STEPS, per_vertex: int = 1, **options: object) -> str:
    return f"WITH RECURSIVE {walk_sql(ordered_sql(graph), start_sql('vertex', per_vertex), n, **options)} {select}"


def steps_of(run: walk.WalkRun) -> DataFrame:
    return run.steps.select("wid", F.col("step").cast("long").alias("step"), F.coalesce("src", F.lit(-1)).alias("src"), "vid")


STEPS_SQL = "SELECT wid, step::BIGINT AS step, coalesce(src, -1) AS src, vid FROM w"

def sizes_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(vertices, arcs) of the main graph, counted in its table."""
    return ordering.degrees(arcs(spark, sf_dir, MAIN)).agg(F.count("*").alias("vertices"), F.coalesce(F.sum("deg"), F.lit(0)).alias("arcs"))


# Graphs.
for _name in GRAPHS:
    if _name != "part_to_supplier":
        add(
            f"graph_{_name}",
            lambda spark, sf_dir, g=_name: arcs(spark, sf_dir, g).select(F.col("a").cast("string").alias("a"), F.col("b").cast("string").alias("b"), "weight"),
            f"WITH {arcs_sql(_name)} SELECT a::VARCHAR AS a, b::VARCHAR AS b, weight FROM raw",
        )
add(
    "graph_vector_knn",
    lambda spark, sf_dir: vector_knn(spark, sf_dir).select("a", "b", "rank"),
    """SELECT a, b, rank::BIGINT AS rank FROM (SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY
    round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 6) DESC, y.vec_id) AS rank FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE rank <= 16""",
)

# Order, buckets, groups, layouts.
_vertices_sql = "SELECT vid, key::VARCHAR AS key, deg FROM v"
_vertices = lambda df: df.select("vid", F.col("key").cast("string").alias("key"), "deg")
add("vertices_by_degree", on(MAIN, lambda og: _vertices(og.vertices)), with_graph(MAIN, _vertices_sql))
add("counting_sort_order", lambda spark, sf_dir: _vertices(ordering.counting_order(ordering.degrees(arcs(spark, sf_dir, MAIN)))), with_graph(MAIN, _vertices_sql))
add("drop_isolated", on("part_to_supplier", lambda og: ordering.drop_isolated(og.vertices, og.edges).select("vid", "deg")), with_graph("part_to_supplier", "SELECT vid, deg FROM v WHERE deg > 0"))
_buckets_sql = "SELECT {b} AS bucket, count(*) AS vertices, round(avg(deg), 6) AS mean_degree, round(100 * sum(deg) / (SELECT count(*) FROM sl), 6)::DOUBLE AS edge_pct FROM v GROUP BY 1"
for _name in (MAIN, "customer_part", "customer_supplier", "copurchase", SMALL, "adjacent_words", "user_event_keys", "geography_tree"):
    add(f"degree_buckets_{_name}", on(_name, ordering.degree_buckets), with_graph(_name, _buckets_sql.format(b=bucket_sql("vid"))))
    add(f"graph_size_{_name}", on(_name, measures.graph_size), with_graph(_name, "SELECT count(*) AS vertices, sum(deg)::BIGINT AS arcs, (4 * sum(deg) + 12 * count(*))::BIGINT AS csr_bytes FROM v"))
for _name in ("adjacent_words", "geography_tree"):
    add(f"low_degree_share_{_name}", on(_name, measures.low_degree_share), with_graph(_name, "SELECT round(100 * count(*) FILTER (deg = 1) / count(*), 6) AS degree_1_pct, round(100 * count(*) FILTER (deg = 2) / count(*), 6) AS degree_2_pct FROM v WHERE deg > 0"))
_top = "top AS (SELECT min(s) AS top FROM range(40) r(s) WHERE ((SELECT count(*) FROM v) + (1::BIGINT << s) - 1) // (1::BIGINT << s) <= 128)"
for _name in (MAIN, "adjacent_words"):
    add(
        f"vertex_groups_{_name}",
        on(_name, ordering.make_groups),
        f"WITH {ordered_sql(_name)}, {_top} SELECT vid >> top AS group_id, min(vid) AS first_vid, count(*) AS n_vertices, sum(deg)::BIGINT AS n_edges, max(deg) AS max_deg, min(deg) AS min_deg FROM v, top WHERE deg > 0 GROUP BY 1",
    )
add("csr_slots", on(MAIN, lambda og: og.slots.select("src", "slot", "dst")), with_graph(MAIN, "SELECT src, slot, dst FROM sl"))
add(
    "regular_runs",
    on("geography_tree", lambda og: og.vertices.where("deg > 0").groupBy(F.col("deg").alias("run_degree")).agg(F.min("vid").alias("first_vid"), F.count("*").alias("n_vertices"))),
    with_graph("geography_tree", "SELECT deg AS run_degree, min(vid) AS first_vid, count(*) AS n_vertices FROM v WHERE deg > 0 GROUP BY 1"),
)

# Starts.
add("init_by_vertex", on(MAIN, lambda og: walk.init_by_vertex(og, 3).select("wid", "vid")), with_graph(MAIN, f"SELECT wid, vid FROM ({start_sql('vertex', 3)})"))
add("init_random_vertex", lambda s, d: walk.init_random_vertex(s, ordered_graph(s, d, MAIN), 5000).select("wid", "vid"), with_graph(MAIN, f"SELECT wid, vid FROM ({start_sql('random', 5000)})"))
add("init_by_edge", lambda s, d: walk.init_by_edge(s, ordered_graph(s, d, MAIN), 5000).select("wid", "vid"), with_graph(MAIN, f"SELECT wid, vid FROM ({start_sql('edge', 5000)})"))
add("init_from_sources", on(MAIN, lambda og: walk.init_from_sources(og, og.vertices.where("vid % 20 = 0").select("vid"), 10).select("wid", "vid")), with_graph(MAIN, "SELECT vid * 10 + k AS wid, vid FROM v, range(10) r(k) WHERE vid % 20 = 0"))

# Walks.
add("walk_direct", on(MAIN, lambda og: steps_of(main_run(og))), main_sql(STEPS_SQL))
add("walk_direct_geography", on("geography_tree", lambda og: steps_of(main_run(og, 4))), main_sql(STEPS_SQL, "geography_tree", 4))
add("walk_direct_words", on("adjacent_words", lambda og: steps_of(main_run(og, 3))), main_sql(STEPS_SQL, "adjacent_words", 3))
add("walk_direct_weighted", on("event_transitions", lambda og: steps_of(walk.walk(og, walk.init_by_vertex(og, 100), STEPS, law=walk.weighted_sample))), main_sql(STEPS_SQL, "event_transitions", STEPS, 100, weighted=True))
add("walk_wide_draws", on(MAIN, lambda og: steps_of(walk.walk(og, walk.init_by_vertex(og), 3, law=lambda w, g, k, s: walk.direct_sample(w, g, k, s, wide=True)))))
add("walk_stochastic_stop", on(MAIN, lambda og: steps_of(walk.walk(og, walk.init_by_vertex(og), 8, stop=0.25))), main_sql(STEPS_SQL, MAIN, 8, stop=0.25))
for _how in ("stop", "stay", "restart"):
    add(f"walk_sinks_{_how}", on("part_to_supplier", lambda og, h=_how: steps_of(walk.walk(og, walk.init_by_vertex(og), 4, on_sink=h))), main_sql(STEPS_SQL, "part_to_supplier", 4, on_sink=_how))
_ps_sql = lambda select, policy="true", n=3: f"WITH {walk.presampled_sql(ordered_sql(MAIN), start_sql('vertex'), n, policy)} {select}"
add("walk_presampled", on(MAIN, lambda og: steps_of(walk.presampled_walk(og, walk.init_by_vertex(og), 3)[0])), _ps_sql(STEPS_SQL))
add(
    "presample_refills",
    on(MAIN, lambda og: walk.presampled_walk(og, walk.init_by_vertex(og), 3)[1].join(og.vertices.select(F.col("vid").alias("src"), "deg"), "src").select("src", "used", F.ceil(F.col("used") / F.col("deg")).alias("refills"))),
    _ps_sql("SELECT src, used, ceil(used / deg)::BIGINT AS refills FROM u JOIN v ON v.vid = u.src"),
)
add("walk_mixed_policy", on(MAIN, lambda og: steps_of(walk.presampled_walk(og, walk.init_by_vertex(og), 3, F.col("vid") < 128)[0])), _ps_sql(STEPS_SQL, "p.vid < 128"))
add("walk_presampled_salted", on(MAIN, lambda og: steps_of(walk.presampled_walk(og, walk.init_by_vertex(og), 2, salts=4)[0])))
add(
    "walk_presampled_weighted",
    on("event_transitions", lambda og: steps_of(walk.presampled_walk(og, walk.init_by_vertex(og, 100), 3, weighted=True)[0])),
    f"WITH {walk.presampled_sql(ordered_sql('event_transitions'), start_sql('vertex', 100), 3, weighted=True)} {STEPS_SQL}",
)
add("walk_second_order_exact", on("copurchase", lambda og: steps_of(second_order.second_order_walk(og, walk.init_by_vertex(og), 4, exact=True))), f"WITH {second_order.second_order_sql(ordered_sql('copurchase'), start_sql('vertex'), 4)} {STEPS_SQL}")
add("walk_second_order_rejection", on("copurchase", lambda og: steps_of(second_order.second_order_walk(og, walk.init_by_vertex(og), 2))))
add("walk_remembering", on(MAIN, lambda og: steps_of(walk.remembering_walk(og, walk.init_by_vertex(og), 4))), f"WITH {walk.remembering_sql(ordered_sql(MAIN), start_sql('vertex'), 4)} {STEPS_SQL}")
add("walk_episodes", on(MAIN, lambda og: steps_of(walk.walk_episodes(og, walk.init_by_vertex(og), og.n_vertices, -(-og.n_vertices // 3), STEPS))), main_sql(STEPS_SQL))
add(
    "edge_membership",
    on("copurchase", lambda og: second_order.has_edge(og.vertices.select(F.col("vid").alias("x"), ((F.col("vid") * 7 + 3) % og.n_vertices).alias("y")), og, "x", "y")),
    with_graph("copurchase", "SELECT x, y, EXISTS (SELECT 1 FROM sl WHERE src = x AND dst = y) AS linked FROM (SELECT vid AS x, (vid * 7 + 3) % (SELECT count(*) FROM v) AS y FROM v)"),
)
_paths = "SELECT wid, string_agg(vid::VARCHAR, ',' ORDER BY step) AS path FROM w GROUP BY wid"
add("walk_paths", on(MAIN, lambda og: walk.paths(main_run(og)).select("wid", F.array_join(F.transform("path", lambda x: x.cast("string")), ",").alias("path"))), main_sql(_paths))
add("walk_edges", on(MAIN, lambda og: walk.sampled_edges(main_run(og)).select("wid", F.col("step").cast("long").alias("step"), "src", "dst")), main_sql("SELECT wid, step::BIGINT AS step, src, vid AS dst FROM w WHERE step > 0"))
add("walk_replicated_mode", on(MAIN, lambda og: steps_of(kernels.walk_replicated(og, walk.init_by_vertex(og), STEPS))), ORACLES["walk_direct"])
add("walk_direct_regular", on("geography_tree", lambda og: steps_of(kernels.walk_replicated(og, walk.init_by_vertex(og), 4, layout="regular"))), ORACLES["walk_direct_geography"])
add("walk_partitioned_mode", on(MAIN, lambda og: steps_of(kernels.walk_partitioned(og, walk.init_by_vertex(og), STEPS))), ORACLES["walk_direct"])
add("baseline_step_sync", on(MAIN, lambda og: steps_of(baselines.step_synchronous(og, walk.init_by_vertex(og), STEPS))), ORACLES["walk_direct"])
add("baseline_local_run", on(MAIN, lambda og: steps_of(baselines.run_until_emigrate(og, walk.init_by_vertex(og), STEPS))), ORACLES["walk_direct"])
add("baseline_block_staged", on(SMALL, lambda og: steps_of(baselines.block_staged(og, walk.init_by_vertex(og), 4))), main_sql(STEPS_SQL, SMALL, 4))
add("baseline_path_at_once", on(MAIN, lambda og: steps_of(baselines.path_at_once(og, walk.init_by_vertex(og), STEPS))), ORACLES["walk_direct"])
add("walk_cheap_generator", on(MAIN, lambda og: steps_of(kernels.walk_replicated(og, walk.init_by_vertex(og), 4, rng="xorshift"))))
add("walk_heavy_generator", on(MAIN, lambda og: steps_of(kernels.walk_replicated(og, walk.init_by_vertex(og), 4, rng="twister"))))

# Plans.
_density, _target = 250, 8
_items = f"{ordered_sql(SMALL)}, {planner.items_sql(_target, _density)}"


def _numbered(og: OrderedGraph) -> tuple[list[list[tuple[int, int]]], list]:
    rows = sorted(planner.candidate_items(og, _density, 0, _target).collect(), key=lambda r: (r["group_id"], r["weight"], -r["bits"]))
    return [[(r["cost"], r["weight"]) for r in rows if r["group_id"] == g] for g in sorted({r["group_id"] for r in rows})], rows


def _dp(og: OrderedGraph) -> DataFrame:
    cost, _ = mckp.solve_mckp(_numbered(og)[0], 64)
    return og.vertices.sparkSession.createDataFrame([(cost,)], "cost long")


def _brute(og: OrderedGraph) -> DataFrame:
    classes = _numbered(og)[0][:4]
    return og.vertices.sparkSession.createDataFrame([(mckp.brute_force(classes, 40), mckp.solve_mckp(classes, 40)[0])], "brute long, dp long")


def _plan_row(plan: planner.WalkPlan, og: OrderedGraph) -> DataFrame:
    return og.vertices.sparkSession.createDataFrame([(plan.cost_ps, plan.weight)], "cost_ps long, weight long")


_class = "classes AS (SELECT group_id AS class, cost, weight FROM items)"
_dp_sql = f"WITH RECURSIVE {_items}, {_class}, {mckp.mckp_sql('classes', 64)}"
add("candidate_items", on(SMALL, lambda og: planner.candidate_items(og, _density, 0, _target)), f"WITH {_items} SELECT group_id, bits, inner_ AS inner, weight, cost FROM items")
add("mckp_dp_costs", on(SMALL, _dp), f"{_dp_sql} SELECT min(cost)::BIGINT AS cost FROM dp WHERE class = (SELECT max(class) FROM classes)")
_brute_dp = mckp.mckp_sql("(SELECT * FROM classes WHERE class < 4)", 40)
add("mckp_bruteforce", on(SMALL, _brute), f"WITH RECURSIVE {_items}, {_class}, {_brute_dp} SELECT min(cost)::BIGINT AS brute, min(cost)::BIGINT AS dp FROM dp WHERE class = 3")
add("plan_auto", on(SMALL, lambda og: _plan_row(planner.plan_auto(og, _density, 64, 0, _target), og).select("cost_ps")), f"{_dp_sql} SELECT min(cost)::BIGINT AS cost_ps FROM dp WHERE class = (SELECT max(class) FROM classes)")
add("plan_uniform_ps", on(MAIN, lambda og: _plan_row(planner.plan_uniform(og, "PS", 256), og)), with_graph(MAIN, planner.equal_plan_sql(256, "PS")))
add("plan_uniform_ds", on(MAIN, lambda og: _plan_row(planner.plan_uniform(og, "DS", 256), og)), with_graph(MAIN, planner.equal_plan_sql(256, "DS")))
add("plan_manual", on(MAIN, lambda og: _plan_row(planner.plan_manual(og, 64, 250, 256), og)), with_graph(MAIN, planner.equal_plan_sql(256, "e // n >= 64")))


def _choice(og: OrderedGraph) -> DataFrame:
    classes, _ = _numbered(og)
    cost, picks = mckp.solve_mckp(classes, 64)
    return og.vertices.sparkSession.createDataFrame([(cost, sum(c[k][1] for c, k in zip(classes, picks, strict=True)), len(picks))], "cost long, weight long, groups long")


add("mckp_choice", on(SMALL, _choice), f"{_dp_sql} SELECT cost, weight, class + 1 AS groups FROM dp WHERE class = (SELECT max(class) FROM classes) ORDER BY cost, weight LIMIT 1")


def _plan_costs(og: OrderedGraph) -> DataFrame:
    plans = {
        "auto": planner.plan_auto(og, _density, 64, 0, _target),
        "uniform PS": planner.plan_uniform(og, "PS", 64, _density, _target),
        "uniform DS": planner.plan_uniform(og, "DS", 64, _density, _target),
        "manual": planner.plan_manual(og, 16, 200, 64, _density, _target),
    }
    return og.vertices.sparkSession.createDataFrame([(k, p.cost_ps) for k, p in plans.items()], "plan string, cost_ps long")


add(
    "plan_costs",
    on(SMALL, _plan_costs),
    f"{_dp_sql} SELECT 'auto' AS plan, min(cost)::BIGINT AS cost_ps FROM dp WHERE class = (SELECT max(class) FROM classes)"
    + "".join(f" UNION ALL SELECT '{k}', cost_ps FROM ({planner.equal_plan_sql(64, how, _density)})" for k, how in (("uniform PS", "PS"), ("uniform DS", "DS"), ("manual", "e // n >= 16"))),
)


def fixed_plan(og: OrderedGraph) -> planner.WalkPlan:
    """Partitions of 4 vertices that pre-sample in the first half of the groups, of a whole group that sample directly in the rest."""
    top = ordering.group_shift(og.n_vertices, 16)
    groups = -(-og.n_vertices // (1 << top))
    shifts = tuple(2 if g < groups // 2 else top for g in range(groups))
    policies = sum((["PS"] * (1 << top - s) if s == 2 else ["DS"] for s in shifts), [])
    return planner.WalkPlan(top, shifts, tuple(policies))


_top16 = _top.replace("<= 128", "<= 16")
_groups = "(((SELECT count(*) FROM v) + (1::BIGINT << top) - 1) // (1::BIGINT << top))"
_half = f"({_groups} // 2)"
_vp = f"CASE WHEN (vid >> top) < {_half} THEN vid >> 2 ELSE ({_half} * (1::BIGINT << (top - 2))) + (vid >> top) - {_half} END"
add("vp_lookup", on(MAIN, lambda og: og.vertices.select("vid", planner.vp_of(F.col("vid"), fixed_plan(og)).alias("vp_id"))), f"WITH {ordered_sql(MAIN)}, {_top16} SELECT vid, ({_vp})::BIGINT AS vp_id FROM v, top")
_vps = f"""vps AS (SELECT *, CASE WHEN first_vid < {_half} * (1::BIGINT << top) THEN 'PS' ELSE 'DS' END AS policy FROM (SELECT ({_vp})::BIGINT AS vp_id, any_value(top) AS top, min(vid) AS first_vid, max(vid) AS last_vid,
  count(*) AS n_vertices, sum(deg)::BIGINT AS n_edges FROM v, top GROUP BY 1)),
leveled AS (SELECT *, {model.level_sql(f"(CASE WHEN policy = 'PS' THEN {model.buffer_set_sql('n_vertices')} ELSE {model.direct_set_sql('n_vertices', 'n_edges')} END)")} AS level FROM vps)"""
add("vertex_partitions", on(MAIN, lambda og: planner.cut_vps(og, fixed_plan(og))), f"WITH {ordered_sql(MAIN)}, {_top16}, {_vps} SELECT vp_id, first_vid, last_vid, n_vertices, n_edges, policy, level FROM leveled")
# Walks by a plan.
_topx = f"({_top16.partition(' AS (')[2]}"
_presampled_half = f"p.vid < ((((SELECT count(*) FROM v) + (1::BIGINT << {_topx}) - 1) // (1::BIGINT << {_topx})) // 2) * (1::BIGINT << {_topx})"
_by_plan = lambda make, n: on(MAIN, lambda og: steps_of(planned.walk_planned(og, walk.init_by_vertex(og), n, make(og))))
add("walk_planned_uniform_ps", _by_plan(lambda og: planner.plan_uniform(og, "PS", 64), 3), _ps_sql(STEPS_SQL))
add("walk_planned_uniform_ds", _by_plan(lambda og: planner.plan_uniform(og, "DS", 64), STEPS), main_sql(STEPS_SQL))
add("walk_planned_manual", _by_plan(fixed_plan, 3), _ps_sql(STEPS_SQL, _presampled_half))
add("walk_planned_auto", _by_plan(lambda og: planner.plan_auto(og, limit=256), 3))
_d = model.DUCK
add(
    "model_bound_time",
    on(MAIN, lambda og: measures.bound_times(planner.cut_vps(og, fixed_plan(og)))),
    f"""WITH {ordered_sql(MAIN)}, {_top16}, {_vps} SELECT policy, level, sum(n_edges)::BIGINT AS walkers, sum(n_edges * CASE WHEN policy = 'PS' THEN {model.presample_cost_sql('n_vertices', 'n_edges', '1000', _d)}
    ELSE {model.direct_cost_sql('n_vertices', 'n_edges', '1000', _d)} END)::BIGINT AS model_ps FROM leveled GROUP BY 1, 2""",
)
add(
    "model_bytes_per_step",
    on(MAIN, lambda og: measures.bytes_per_step(planner.cut_vps(og, fixed_plan(og)))),
    f"WITH {ordered_sql(MAIN)}, {_top16}, {_vps} SELECT round(sum(n_edges * (8 + CASE WHEN level = 'DRAM' THEN 64 ELSE 4 END + CASE WHEN policy = 'PS' THEN 8 ELSE 0 END)) / sum(n_edges), 6)::DOUBLE AS bytes_per_step FROM leveled",
)


def _profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Model costs of uniform partitions, over sizes, the degrees that the main graph has, and densities."""
    longs = lambda name, values: F.explode(F.array(*(F.lit(x).cast("long") for x in values))).alias(name)
    grid = ordering.degrees(arcs(spark, sf_dir, MAIN)).select(F.col("deg").alias("degree")).distinct()
    grid = grid.select("degree", longs("n", (1 << a for a in range(4, 21, 2)))).select("n", "degree", longs("density", (250, 1000)))
    cost = lambda text: F.expr(f"cast({text} as bigint)")
    return grid.withColumn("e", F.col("n") * F.col("degree")).select("n", "degree", "density", cost(model.presample_cost_sql("n", "e", "density", model.SPARK)).alias("presample_ps"), cost(model.direct_cost_sql("n", "e", "density", model.SPARK)).alias("direct_ps"))


add(
    "model_profile",
    _profile,
    f"""WITH {arcs_sql(MAIN)} SELECT n, degree, density, ({model.presample_cost_sql('n', 'e', 'density', _d)})::BIGINT AS presample_ps, ({model.direct_cost_sql('n', 'e', 'density', _d)})::BIGINT AS direct_ps FROM
    (SELECT *, n * degree AS e FROM (SELECT 1::BIGINT << (4 + 2 * a) AS n FROM range(9) r(a)), (SELECT DISTINCT count(*)::BIGINT AS degree FROM raw GROUP BY a), (VALUES (250::BIGINT), (1000::BIGINT)) d(density))""",
)


def _lookup(og: OrderedGraph) -> DataFrame:
    spark = og.vertices.sparkSession
    return planner.lookup_cost(planner.cut_vps(og, fixed_plan(og)), planner.model_grid(spark), 1000).select("vp_id", "size_bits", "degree_step", "presample_ps", "direct_ps")


_size, _deg = "(1::BIGINT << size_bits)", f"(floor(power({1 + planner.PERCENT / 100}, degree_step)))::BIGINT"
add(
    "profile_lookup",
    on(MAIN, _lookup),
    f"""WITH {ordered_sql(MAIN)}, {_top16}, {_vps}, placed AS (SELECT vp_id, ceil(log2(n_vertices))::BIGINT AS size_bits, floor(ln(greatest(n_edges // n_vertices, 1)::DOUBLE) / ln({1 + planner.PERCENT / 100}::DOUBLE) + 1e-9)::BIGINT AS degree_step FROM vps),
    g AS (SELECT vp_id, size_bits, degree_step, {_size} AS n, {_size} * {_deg} AS e FROM placed)
    SELECT vp_id, size_bits, degree_step, ({model.presample_cost_sql('n', 'e', '1000', _d)})::BIGINT AS presample_ps, ({model.direct_cost_sql('n', 'e', '1000', _d)})::BIGINT AS direct_ps FROM g""",
)
add(
    "aligned_footprint",
    on(MAIN, lambda og: measures.aligned_footprint(walk.init_by_vertex(og, 10), lambda c: planner.vp_of(c, fixed_plan(og)))),
    f"WITH {ordered_sql(MAIN)}, {_top16} SELECT count(*) AS vps, sum(8 * n)::BIGINT AS bytes, sum((8 * n + 63) // 64 * 64)::BIGINT AS aligned_bytes FROM (SELECT ({_vp})::BIGINT AS vp_id, 10 * count(*) AS n FROM v, top WHERE deg > 0 GROUP BY 1)",
)
add(
    "density_by_mode",
    lambda s, d: measures.density_by_mode(sizes_of(s, d), 1 << 26, 2),
    with_graph(MAIN, "SELECT 'P' AS mode, greatest(2 * (1 << 26) - 2 * c, 0) // 8 AS walkers, round((greatest(2 * (1 << 26) - 2 * c, 0) // 8) / e, 6) AS density FROM (SELECT (4 * sum(deg) + 12 * count(*))::BIGINT AS c, sum(deg) AS e FROM v) UNION ALL SELECT 'R', greatest((1 << 26) - 2 * c, 0) // 8, round((greatest((1 << 26) - 2 * c, 0) // 8) / e, 6) FROM (SELECT (4 * sum(deg) + 12 * count(*))::BIGINT AS c, sum(deg) AS e FROM v)"),
)
add(
    "walker_capacity",
    on(MAIN, lambda og: measures.graph_size(og).select("csr_bytes", F.floor((F.lit(1 << 30) - 2 * F.col("csr_bytes")) / 8).alias("streaming"), F.floor((F.lit(1 << 30) - 2 * F.col("csr_bytes")) / (4 * 81)).alias("with_paths"))),
    with_graph(MAIN, "SELECT c AS csr_bytes, ((1 << 30) - 2 * c) // 8 AS streaming, ((1 << 30) - 2 * c) // 324 AS with_paths FROM (SELECT (4 * sum(deg) + 12 * count(*))::BIGINT AS c FROM v)"),
)
def _episodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten walkers a vertex in runs of 4000, as `planner.episodes` cuts them."""
    n = sizes_of(spark, sf_dir).where("vertices > 0").select((10 * F.col("vertices")).alias("n"))
    runs = n.select("n", F.explode(F.expr("sequence(0L, (n - 1) div 4000)")).alias("episode"))
    return runs.select("episode", (4000 * F.col("episode")).alias("first_wid"), F.least("n", 4000 * (F.col("episode") + 1)).alias("last_wid"))


add(
    "episode_plan",
    _episodes,
    with_graph(MAIN, "SELECT i AS episode, 4000 * i AS first_wid, least(n, 4000 * (i + 1)) AS last_wid FROM (SELECT 10 * count(*) AS n FROM v), range(100000) r(i) WHERE 4000 * i < n"),
)
add(
    "state_footprint",
    lambda s, d: sizes_of(s, d).select((10 * F.col("vertices")).alias("walkers")).select("walkers", (F.col("walkers") * 16).alias("explicit"), (F.col("walkers") * 8).alias("implicit")),
    with_graph(MAIN, "SELECT n AS walkers, n * 16 AS explicit, n * 8 AS implicit FROM (SELECT 10 * count(*) AS n FROM v)"),
)
add("io_demand", on(MAIN, lambda og: measures.graph_size(og).select(F.round(F.col("csr_bytes") * 80 / 881, 6).alias("bytes_per_second"))), with_graph(MAIN, "SELECT round((4 * sum(deg) + 12 * count(*)) * 80 / 881, 6)::DOUBLE AS bytes_per_second FROM v"))

# Shuffles.
_vp64 = lambda c: F.shiftright(c, 6)
_walkers = lambda og: walk.init_by_vertex(og, 2).select("wid", ((F.col("vid") * 31) % og.n_vertices).alias("vid"))
_w = f"ww AS (SELECT wid, (vid * 31) % (SELECT count(*) FROM v) AS vid FROM ({start_sql('vertex', 2)}))"
add("shuffle_counts", on(MAIN, lambda og: shuffle.count_per_bin(_walkers(og), _vp64(F.col("vid")))), f"WITH {ordered_sql(MAIN)}, {_w} SELECT wid // 1024 AS block, vid >> 6 AS vp, count(*) AS n FROM ww GROUP BY 1, 2")
_positions = f"WITH {ordered_sql(MAIN)}, {_w} SELECT wid, vid, vid >> 6 AS vp, (row_number() OVER (ORDER BY vid >> 6, wid) - 1)::BIGINT AS position FROM ww"
add("shuffle_positions", on(MAIN, lambda og: shuffle.count_then_place(_walkers(og), _vp64(F.col("vid")))), _positions)
add("shuffle_two_level", on(MAIN, lambda og: shuffle.two_level(_walkers(og), F.shiftright("vid", 9), _vp64(F.col("vid")), 8)), f"WITH {ordered_sql(MAIN)}, {_w} SELECT wid, vid, vid >> 9 AS bin, vid >> 6 AS vp FROM ww")


def _reverse(og: OrderedGraph) -> DataFrame:
    placed = shuffle.count_then_place(_walkers(og), _vp64(F.col("vid")))
    return shuffle.reverse_shuffle(placed, placed.select("position", (F.col("vid") + 1).alias("vid")))


add("reverse_shuffle", on(MAIN, _reverse), f"WITH {ordered_sql(MAIN)}, {_w} SELECT wid, vid + 1 AS vid FROM ww")
add("implicit_identity", on(MAIN, lambda og: shuffle.from_blocks(shuffle.to_blocks(_walkers(og)))), f"WITH {ordered_sql(MAIN)}, {_w} SELECT wid, vid FROM ww")

# Measures.
_density_sql = "SELECT vid >> 6 AS vp, round(coalesce(sum(n), 0) / sum(deg), 6)::DOUBLE AS density FROM v LEFT JOIN (SELECT vid, count(*) AS n FROM w WHERE step = 3 GROUP BY vid) USING (vid) GROUP BY 1"


def _walker_density(og: OrderedGraph) -> DataFrame:
    seen = main_run(og, 3).steps.where("step = 3").groupBy("vid").agg(F.count("*").alias("n"))
    return og.vertices.join(seen, "vid", "left").groupBy(_vp64(F.col("vid")).alias("vp")).agg(F.round(F.coalesce(F.sum("n"), F.lit(0)) / F.sum("deg"), 6).alias("density"))


add("walker_density", on(MAIN, _walker_density), main_sql(_density_sql, n=3))
for _name, _n in ((MAIN, STEPS), ("adjacent_words", 3)):
    add(
        f"visit_share_by_bucket_{_name}",
        lambda s, d, g=_name, n=_n: measures.visit_share(walk.walk(ordered_graph(s, d, g), walk.init_by_edge(s, ordered_graph(s, d, g), ordered_graph(s, d, g).n_vertices), n), ordered_graph(s, d, g)).select("bucket", "visits", "edge_pct", "visit_pct"),
        f"""WITH RECURSIVE {walk_sql(ordered_sql(_name), start_sql('edge', None), _n)} SELECT bucket, visits, edge_pct, round(100 * visits / sum(visits) OVER (), 6)::DOUBLE AS visit_pct FROM
        (SELECT {bucket_sql('vid')} AS bucket, round(100 * sum(deg) / (SELECT count(*) FROM sl), 6)::DOUBLE AS edge_pct FROM v GROUP BY 1) JOIN (SELECT {bucket_sql('vid')} AS bucket, count(*) AS visits FROM w WHERE step > 0 GROUP BY 1) USING (bucket)""",
    )
add("init_effect", lambda s, d: measures.visit_share(walk.walk(ordered_graph(s, d, MAIN), walk.init_random_vertex(s, ordered_graph(s, d, MAIN), ordered_graph(s, d, MAIN).n_vertices), 1), ordered_graph(s, d, MAIN)).select("bucket", "visits"), f"WITH RECURSIVE {walk_sql(ordered_sql(MAIN), start_sql('random', None), 1)} SELECT {bucket_sql('vid')} AS bucket, count(*) AS visits FROM w WHERE step > 0 GROUP BY 1")
add("cross_partition_moves", on(MAIN, lambda og: measures.cross_partition_moves(main_run(og), lambda c: F.shiftright(c, 9)).select(F.col("step").cast("long").alias("step"), "moves", "crossing", "share")), main_sql("SELECT step::BIGINT AS step, count(*) AS moves, count(*) FILTER (src >> 9 <> vid >> 9) AS crossing, round(count(*) FILTER (src >> 9 <> vid >> 9) / count(*), 6) AS share FROM w WHERE step > 0 GROUP BY step"))
add("walker_mobility", on(MAIN, lambda og: measures.mobility(main_run(og))), main_sql("SELECT round(avg(d), 6) AS mean_distinct, round(avg(n), 6) AS mean_stops, count(*) AS walkers FROM (SELECT wid, count(DISTINCT vid) AS d, count(*) AS n FROM w GROUP BY wid)"))
_vp_src = _vp.replace("vid", "src")
add("plan_profile_share", on(MAIN, lambda og: measures.plan_profile(planner.cut_vps(og, fixed_plan(og)), main_run(og), lambda c: planner.vp_of(c, fixed_plan(og))).select("policy", "level", "vps", "steps")), f"WITH RECURSIVE {walk_sql(ordered_sql(MAIN), start_sql('vertex'), STEPS)}, {_top16}, {_vps} SELECT policy, level, count(*) AS vps, coalesce(sum(n), 0)::BIGINT AS steps FROM leveled LEFT JOIN (SELECT ({_vp_src})::BIGINT AS vp_id, count(*) AS n FROM w, top WHERE step > 0 GROUP BY 1) USING (vp_id) GROUP BY 1, 2")
add("ps_walker_share", on(MAIN, lambda og: measures.ps_share(main_run(og), planned.policy_of(fixed_plan(og), planner.vp_of(F.col("src"), fixed_plan(og))) == "PS")), main_sql(f"SELECT round(100 * count(*) FILTER ({_presampled_half.replace('p.vid', 'src')}) / count(*), 6) AS ps_pct FROM w WHERE step > 0"))
add("chi2_transitions", on(SMALL, lambda og: measures.chi2_transitions(main_run(og, 5, 20), og)), main_sql("SELECT src, moves, deg, round(sq * deg / moves - moves, 6)::DOUBLE AS chi2 FROM (SELECT src, sum(n)::BIGINT AS moves, sum(n * n)::BIGINT AS sq FROM (SELECT src, vid, count(*) AS n FROM w WHERE step > 0 GROUP BY 1, 2) GROUP BY src) JOIN v ON v.vid = src WHERE moves >= 5 * deg", SMALL, 5, 20))


def _uniform(og: OrderedGraph) -> DataFrame:
    return og.vertices.where("deg > 0").select("vid", F.lit(1.0 / og.n_vertices).alias("p"))


_law = lambda n: f"l0_ AS (SELECT vid, 1.0::DOUBLE / (SELECT count(*) FROM v) AS p FROM v), " + ", ".join(f"l{i}_ AS (SELECT dst AS vid, sum(p / deg) AS p FROM l{i - 1}_ l JOIN sl ON sl.src = l.vid JOIN v ON v.vid = sl.src GROUP BY dst)" for i in range(1, n + 1))  # noqa: E731, F541
add("exact_distribution", on(SMALL, lambda og: baselines.exact_distribution(og, _uniform(og), 4).select("vid", F.round("p", 9).alias("p"))), f"WITH {ordered_sql(SMALL)}, {_law(4)} SELECT vid, round(p, 9) AS p FROM l4_")
add("tv_distance", on(SMALL, lambda og: measures.tv_distance(main_run(og, 4, 20), baselines.exact_distribution(og, _uniform(og), 4))), f"WITH RECURSIVE {walk_sql(ordered_sql(SMALL), start_sql('vertex', 20), 4)}, {_law(4)} SELECT round(sum(abs(coalesce(n, 0) / t - coalesce(p, 0))) / 2, 6) AS tv, any_value(t) AS walkers FROM (SELECT vid, count(*) AS n FROM w WHERE step = 4 GROUP BY vid) FULL JOIN l4_ USING (vid), (SELECT count(*) AS t FROM w WHERE step = 4)")


def _cache(og: OrderedGraph) -> DataFrame:
    csr = kernels.collect_csr(og)
    stops = kernels.run_csr(csr, np.arange(og.n_vertices), np.arange(og.n_vertices), 3)
    rows = []
    for by_walker in (True, False):
        sim = measures.CacheSimulator((1 << 10, 1 << 13, 1 << 16)).run(measures.walk_trace(csr.offsets, stops, by_walker))
        rows += [("path at once" if by_walker else "by vertex", level + 1, sim.hits[level], sim.misses[level]) for level in range(3)]
    return og.vertices.sparkSession.createDataFrame(rows, "order string, level long, hits long, misses long")


add("cache_sim_hits", on(SMALL, _cache))
add("memory_profile", on(SMALL, measures.memory_profile))
add("diameter_estimate", on(SMALL, lambda og: og.vertices.sparkSession.createDataFrame([(measures.diameter_estimate(og),)], "diameter long")))

# Apps.
_power = "r0 AS (SELECT vid, 1.0::DOUBLE / (SELECT count(*) FROM v) AS s FROM v), " + ", ".join(
    f"r{i} AS (SELECT v.vid, 0.15 / (SELECT count(*) FROM v) + 0.85 * coalesce(f, 0) AS s FROM v LEFT JOIN (SELECT dst AS vid, sum(s / deg) AS f FROM r{i - 1} r JOIN sl ON sl.src = r.vid JOIN v ON v.vid = sl.src GROUP BY dst) USING (vid))" for i in range(1, 11)
)
add("pagerank_power", on(SMALL, lambda og: apps.pagerank_power(og).select("vid", F.round("score", 9).alias("score"))), f"WITH {ordered_sql(SMALL)}, {_power} SELECT vid, round(s, 9)::DOUBLE AS score FROM r10")
_last = "(SELECT wid, arg_max(vid, step) AS vid, arg_min(vid, step) AS source FROM w GROUP BY wid)"
_END = 1 << 30
add("pagerank_walks", on(SMALL, lambda og: apps.walk_scores(og, walk.init_by_vertex(og, 10), 0.15)), main_sql(f"SELECT vid, count(*) AS n FROM {_last} GROUP BY vid", SMALL, _END, 10, stop=0.15))
add("ppr_walks", on(SMALL, lambda og: apps.walk_scores(og, walk.init_by_vertex(og, 50), 0.15, by_source=True)), main_sql(f"SELECT source, vid, count(*) AS n FROM {_last} GROUP BY 1, 2", SMALL, _END, 50, stop=0.15))
add("visit_scores", on(MAIN, lambda og: apps.visit_scores(main_run(og))), main_sql("SELECT vid, count(*) AS visits FROM w GROUP BY vid"))
add("walk_subgraph", on(MAIN, lambda og: apps.walk_subgraph(og, main_run(og, 3))), f"WITH RECURSIVE {walk_sql(ordered_sql(MAIN), start_sql('vertex'), 3)} SELECT src, dst FROM sl WHERE src IN (SELECT vid FROM w) AND dst IN (SELECT vid FROM w)")
_hop = lambda i, prev, fan: f"h{i} AS (SELECT {i}::BIGINT AS hop, src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY h, dst) AS r FROM (SELECT *, {mix32_sql('h', 'src', 'dst', 7 + i)} FROM (SELECT src, dst FROM sl WHERE src IN ({prev})))) WHERE r <= {fan})"
add("neighbor_sample", on(MAIN, lambda og: apps.neighbor_sample(og, og.vertices.where("vid % 20 = 0").select("vid"), (5, 3)).select(F.col("hop").cast("long").alias("hop"), "src", "dst")), f"WITH {ordered_sql(MAIN)}, {_hop(1, 'SELECT vid FROM v WHERE vid % 20 = 0', 5)}, {_hop(2, 'SELECT dst FROM h1', 3)} SELECT * FROM h1 UNION ALL SELECT * FROM h2")
add("skipgram_pairs", on(MAIN, lambda og: apps.skipgram_pairs(main_run(og), 2)), main_sql("SELECT a.vid AS u, b.vid AS v, count(*) AS n FROM w a JOIN w b ON a.wid = b.wid AND abs(a.step - b.step) BETWEEN 1 AND 2 GROUP BY 1, 2"))
add("negative_pairs", on(MAIN, lambda og: apps.negative_pairs(og, 5)), with_graph(MAIN, f"SELECT DISTINCT u, v FROM (SELECT u, (h * (SELECT count(*) FROM v)) >> 32 AS v FROM (SELECT *, {mix32_sql('h', 'u', 'k', 9)} FROM (SELECT vid AS u, k FROM v, range(5) r(k)))) WHERE u <> v AND (u, v) NOT IN (SELECT (src, dst) FROM sl)"))
add("estimate_mean_degree", on(MAIN, lambda og: apps.estimate_mean(main_run(og), F.col("deg"))), main_sql("SELECT round(count(*) / sum(1 / deg), 6) AS estimate, count(*) AS samples FROM w WHERE step > 0 AND deg > 0"))
add("estimate_size", on(SMALL, lambda og: apps.estimate_size(main_run(og, 4, 20))), main_sql("SELECT round(d * inv * (n - 1) / (n * greatest(pairs, 1)), 6) AS estimate FROM (SELECT count(*) AS n, sum(deg) AS d, sum(1 / deg) AS inv FROM w WHERE step = 4), (SELECT sum(c * (c - 1)) AS pairs FROM (SELECT vid, count(*) AS c FROM w WHERE step = 4 GROUP BY vid))", SMALL, 4, 20))
add("recommend_parts", on("customer_part", lambda og: apps.recommend(og, walk.walk(og, walk.init_from_sources(og, og.vertices.where("vid % 20 = 0").select("vid"), 30), 3), 5)), f"""WITH RECURSIVE {walk_sql(ordered_sql('customer_part'), 'SELECT vid * 30 + k AS wid, vid, deg FROM v, range(30) r(k) WHERE vid % 20 = 0 AND deg > 0', 3)}, c AS (SELECT h.vid AS source, w.vid, count(*) AS visits FROM w JOIN w h ON h.wid = w.wid AND h.step = 0 WHERE w.step > 0 AND h.vid <> w.vid GROUP BY 1, 2)
SELECT * FROM (SELECT source, vid, visits, row_number() OVER (PARTITION BY source ORDER BY visits DESC, vid) AS rank FROM c WHERE NOT EXISTS (SELECT 1 FROM sl WHERE sl.src = source AND sl.dst = c.vid)) WHERE rank <= 5""")
_knn = ORACLES["graph_vector_knn"]


def _label_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    og = ordering.order_by_degree(vector_knn(spark, sf_dir).select("a", "b", F.lit(1).cast("long").alias("weight")))
    labels = read_table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("key"), F.col("label").cast("long").alias("label"))
    return apps.label_share(og, main_run(og, 3), labels)


add(
    "label_share",
    _label_share,
    f"""WITH RECURSIVE {walk_sql(ordered_sql('', f"raw AS (SELECT a, b, 1::BIGINT AS weight FROM ({_knn}))"), start_sql('vertex'), 3)}, named AS (SELECT vid, label FROM v JOIN embeddings ON vec_id = key),
    home AS (SELECT wid, vid AS start FROM w WHERE step = 0) SELECT w.step::BIGINT AS step, count(*) AS walkers, count(*) FILTER (a.label = b.label) AS same, round(count(*) FILTER (a.label = b.label) / count(*), 6) AS share
    FROM w JOIN home USING (wid) JOIN named a ON a.vid = w.vid JOIN named b ON b.vid = home.start GROUP BY 1""",
)
add("path_predicates", on(MAIN, lambda og: apps.path_predicates(main_run(og), 0)), main_sql("SELECT count(*) AS walks, count(*) FILTER (c) AS contain, count(*) FILTER (b) AS return_, round(avg(d), 6) AS mean_distinct FROM (SELECT wid, bool_or(vid = 0) AS c, bool_or(step > 0 AND vid = home) AS b, count(DISTINCT vid) AS d FROM (SELECT *, first_value(vid) OVER (PARTITION BY wid ORDER BY step) AS home FROM w) GROUP BY wid)"))
add(
    "fn_hash_mix32",
    lambda s, d: with_mix32(read_table(s, d, "lineitem").select(F.col("l_orderkey").alias("a"), F.col("l_linenumber").alias("b")), "h", F.col("a"), F.col("b"), 5),
    f"SELECT a, b, h FROM (SELECT l_orderkey AS a, l_linenumber AS b, {mix32_sql('h', 'l_orderkey', 'l_linenumber', 5)} FROM lineitem)",
)
