"""Walks, plans and measures: worked examples, exact twins, invariants, and laws by chi-square."""

import os

import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

import __spark_entry__ as entry_point
from walkbatch.functions.rng import Twister, XorShiftStar, mix32
from walkbatch import experiments
from walkbatch.operators import baselines, kernels, measures, ordering, planned, second_order, shuffle, walk
from walkbatch.plans import mckp, model, planner
from walkbatch.registry import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


def graph(spark, pairs, directed=False):
    rows = spark.createDataFrame(pairs, "a long, b long")
    if not directed:
        rows = rows.unionAll(rows.select(F.col("b").alias("a"), F.col("a").alias("b")))
    return ordering.order_by_degree(rows.distinct().withColumn("weight", F.lit(1).cast("long")))


@pytest.fixture(scope="module")
def tiny(spark):
    """Eight vertices: two hubs of degree 6 and 4, then vertices of degree 2 and 1."""
    return graph(spark, [(0, 1), (0, 2), (0, 3), (0, 4), (0, 5), (0, 6), (1, 2), (1, 3), (1, 7)])


@pytest.fixture(scope="module")
def star(spark):
    return graph(spark, [(0, i) for i in range(1, 3001)])


def steps_of(run):
    return sorted((r.wid, r.step, r.vid) for r in run.steps.collect())


def test_order_and_slots(tiny):
    deg = {r.vid: r.deg for r in tiny.vertices.collect()}
    assert [deg[v] for v in range(8)] == [6, 4, 2, 2, 1, 1, 1, 1]
    assert {(r.vid, r.key) for r in tiny.vertices.where("deg > 1").collect()} == {(0, 0), (1, 1), (2, 2), (3, 3)}
    assert sorted((r.src, r.slot) for r in tiny.slots.collect()) == [(v, s) for v in range(8) for s in range(deg[v])]


def test_counting_order_agrees(spark, star):
    rows = star.vertices.select("key", "deg")
    assert sorted(map(tuple, ordering.counting_order(rows).collect())) == sorted(map(tuple, star.vertices.select("vid", "key", "deg").collect()))


def test_every_mode_and_baseline_walks_the_same_paths(tiny):
    start = walk.init_by_vertex(tiny, 5)
    want = steps_of(walk.walk(tiny, start, 6))
    assert len(want) == 8 * 5 * 7
    for run in (
        kernels.walk_replicated(tiny, start, 6),
        kernels.walk_replicated(tiny, start, 6, layout="regular"),
        kernels.walk_partitioned(tiny, start, 6, parts=3),
        planned.walk_planned(tiny, start, 6, planner.plan_uniform(tiny, "DS", 4, target=4)),
        walk.walk_episodes(tiny, start, 40, 15, 6),
        baselines.block_staged(tiny, start, 6, parts=3),
        baselines.step_synchronous(tiny, start, 6),
        baselines.run_until_emigrate(tiny, start, 6, parts=3),
        baselines.path_at_once(tiny, start, 6),
    ):
        assert steps_of(run) == want


def test_paths_follow_arcs_and_have_full_length(tiny):
    run = walk.walk(tiny, walk.init_by_vertex(tiny, 3), 5)
    assert {len(r.path) for r in walk.paths(run).collect()} == {6}
    moves = walk.sampled_edges(run).select("src", "dst")
    assert moves.exceptAll(moves.join(tiny.edges, ["src", "dst"], "left_semi")).isEmpty()


def test_presampling_refills_and_uses_each_sample_once(tiny):
    run, cursors = walk.presampled_walk(tiny, walk.init_by_vertex(tiny, 20), 4)
    used = {r.src: r.used for r in cursors.collect()}
    visits = {r.src: r.n for r in run.steps.where("step > 0").groupBy("src").agg(F.count("*").alias("n")).collect()}
    assert used == visits
    salted, _ = walk.presampled_walk(tiny, walk.init_by_vertex(tiny, 20), 4, salts=3)
    assert salted.steps.count() == run.steps.count()


def test_planned_walks_equal_the_relational_form(spark, tiny, star):
    """For any plan: partitions of both policies, of one degree or several, buffers that outlive a step, and sinks."""
    directed = graph(spark, [(a, b) for a in range(6) for b in range(9) if a != b and (a * b) % 4 < 2], directed=True)
    for og, per in ((tiny, 9), (star, 2), (directed, 7)):
        start = walk.init_by_vertex(og, per)
        auto = planner.plan_auto(og, density=500, limit=64, target=8)
        mixed = planner.WalkPlan(auto.group_shift, auto.shifts, tuple("PS" if k % 2 == 0 else "DS" for k in range(len(auto.policies))))
        measured = planner.plan_auto(og, 250, 64, target=8, profile=planner.model_grid(spark))
        for plan in (auto, mixed, measured):
            want, _ = walk.presampled_walk(og, start, 4, planned.presamples(plan))
            assert steps_of(planned.walk_planned(og, start, 4, plan)) == steps_of(want)


def test_a_profile_of_the_model_plans_like_the_model(spark, star):
    profile = planner.model_grid(spark)
    plan = planner.plan_auto(star, 1000, 128, target=16, profile=profile)
    assert plan.weight <= 128 and set(plan.policies) <= {"PS", "DS"}
    parts = spark.createDataFrame([(1, 64, 64 * 100), (2, 1, 1), (3, 1 << 12, 1 << 12)], "vp_id long, n_vertices long, n_edges long")
    got = {r.vp_id: r for r in planner.lookup_cost(parts, profile, 900).collect()}
    assert {k: (r.size_bits, 1.05**r.degree_step <= d < 1.05 ** (r.degree_step + 1)) for (k, r), d in zip(sorted(got.items()), (100, 1, 1), strict=True)} == {1: (6, True), 2: (0, True), 3: (12, True)}


def test_arcs_are_not_exchanged(spark, star):
    """Neither a slot step nor a step over blocks moves the arcs: no exchange above their scans, no sort either."""
    import contextlib
    import io

    start = walk.init_by_vertex(star)
    blocks = planned.graph_blocks(star, 4, lambda c: kernels.pid_of_arcs(star, 4, c))
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        walkers = start.withColumn("part", kernels.pid_of_arcs(star, 4, F.col("vid")))
        for df, table in ((walk.direct_sample(start, star, 1), star.slots), (walkers.groupBy("part").cogroup(blocks.groupBy("part")).applyInArrow(lambda a, b: a, walkers.schema), blocks)):
            text = io.StringIO()
            with contextlib.redirect_stdout(text):
                df.explain("simple")
            lines = text.getvalue().splitlines()
            at = next(i for i, line in enumerate(lines) if "Bucketed: true" in line)
            depth, above = lines[at].index("FileScan"), []
            for line in reversed(lines[:at]):
                indent = len(line) - len(line.lstrip(" :+-*()0123456789"))
                if indent < depth:
                    above.append(line)
                    depth = indent
            assert above and not any("Exchange" in line for line in above), text.getvalue()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_slots_and_weights_of_a_hub_are_numbered_in_runs(spark):
    rows = spark.range(3000).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), (F.col("id") % 5 + 1).alias("weight")).repartition(7)
    got = ordering.running_weights(ordering.number_slots(rows), chunk=4).orderBy("slot").collect()
    weights = np.array([r.weight for r in got])
    assert [r.dst for r in got] == list(range(3000)) == [r.slot for r in got]
    assert [r.low for r in got] == (np.cumsum(weights) - weights).tolist()


def test_weighted_steps_meet_few_rows(spark):
    """A hub with uneven weights: two ranges an arc at most, and the law is kept by direct and by pre-sampled steps."""
    arcs = [(0, i, 1 if i > 3 else 200 * i) for i in range(1, 301)]
    og = ordering.order_by_degree(spark.createDataFrame(arcs, "a long, b long, weight long"))
    _, ranges = walk.weighted_slots(og)
    assert ranges.count() <= 2 * len(arcs)
    hub = og.vertices.where("deg > 0").first().vid
    walkers = spark.range(9000).select(F.col("id").alias("wid"), F.lit(hub).alias("vid"), F.lit(300).cast("long").alias("deg"))
    total = sum(a[2] for a in arcs)
    name = {r.vid: r.key for r in og.vertices.collect()}
    pre, cursors = walk.presample_step(walkers, spark.createDataFrame([], "src long, salt long, used long"), og, weighted=True)
    for moved in (walk.weighted_sample(walkers, og, 1), pre):
        n = {name[r.vid]: r.n for r in moved.groupBy("vid").agg(F.count("*").alias("n")).collect()}
        assert sum(n.values()) == 9000 and all(abs(n[k] / 9000 - 200 * k / total) < 0.02 for k in (1, 2, 3))
    assert cursors.first().used == 9000


def test_remembering_walks_avoid_their_last_stops(spark):
    ring = graph(spark, [(i, (i + 1) % 9) for i in range(9)])
    run = walk.remembering_walk(ring, walk.init_by_vertex(ring, 20), 6, order=2, tries=12)
    back = [p for p in (r.path for r in walk.paths(run).collect()) for a, b in zip(p, p[2:]) if a == b]
    assert len(back) < 0.02 * 180 * 5


def test_presampled_buffers_hold_what_is_left():
    csr = kernels.Csr.build(np.array([0, 0, 0, 1]), np.array([1, 2, 3, 0]), 4)
    buffers = kernels.PresampledBuffers(csr, np.random.default_rng(1))
    first = buffers.take(np.array([0, 0, 1]))
    assert buffers.refills == 2 and buffers.used.tolist() == [2, 1, 0, 0] and first[2] == 0
    buffers.take(np.array([0, 0]))
    assert buffers.refills == 3 and buffers.used[0] == 1
    assert buffers.take(np.array([3])).tolist() == [-1]


@pytest.mark.parametrize("form", ["direct", "presampled", "second"])
def test_laws_by_chi_square(tiny, form):
    start = walk.init_by_vertex(tiny, 200)
    if form == "direct":
        run = walk.walk(tiny, start, 5)
    elif form == "presampled":
        run, _ = walk.presampled_walk(tiny, start, 5)
    else:
        run = second_order.second_order_walk(tiny, start, 2, second_order.SecondOrder(1, 1, 1))
    for r in measures.chi2_transitions(run, tiny).collect():
        assert r.chi2 < r.deg - 1 + 5 * np.sqrt(2 * max(r.deg - 1, 1)) + 1e-9


def test_second_order_weights(spark):
    """Triangle with a tail: from 0 after 1, back to 1 weighs 1, the common neighbour 2 weighs 2, the far vertex 3 weighs 4."""
    og = graph(spark, [(0, 1), (1, 2), (0, 2), (0, 3)])
    at = {r.key: r.vid for r in og.vertices.collect()}
    walkers = spark.range(4000).select(F.col("id").alias("wid"), F.lit(at[0]).alias("vid"), F.lit(at[1]).alias("prev"), F.lit(3).cast("long").alias("deg"))
    for step in (second_order.exact_step, second_order.rejection_step):
        n = {r.vid: r.n for r in step(walkers, og, second_order.SecondOrder(), 2).groupBy("vid").agg(F.count("*").alias("n")).collect()}
        share = [n[at[k]] / 4000 for k in (1, 2, 3)]
        assert np.allclose(share, [1 / 7, 2 / 7, 4 / 7], atol=0.03) and sum(n.values()) == 4000


def test_hub_walkers_and_edge_starts(spark, star):
    run = walk.walk(star, walk.init_by_edge(spark, star, 6000), 2)
    share = {r.step: r.n for r in run.steps.where("vid = 0").groupBy("step").agg(F.count("*").alias("n")).collect()}
    assert all(abs(n - 3000) < 200 for n in share.values())


def test_sinks(spark):
    og = graph(spark, [(0, 1), (1, 2)], directed=True)
    start = walk.init_by_vertex(og)
    ends = {h: {r.wid: r.vid for r in walk.walk(og, start, 3, on_sink=h).steps.where("step = 3").collect()} for h in ("stop", "stay", "restart")}
    assert ends["stop"] == {} and set(ends["stay"].values()) == {2} and len(ends["restart"]) == 2


def test_shuffle_is_stable_and_reversible(tiny):
    walkers = walk.init_by_vertex(tiny, 50).select("wid", ((F.col("vid") * 5) % 8).alias("vid"))
    placed = shuffle.count_then_place(walkers, F.shiftright("vid", 1), block=16).orderBy("position").collect()
    assert [r.position for r in placed] == list(range(400))
    assert [(r.vp, r.wid) for r in placed] == sorted((r.vp, r.wid) for r in placed)
    assert sorted(map(tuple, shuffle.from_blocks(shuffle.to_blocks(walkers, 5), 5).collect())) == sorted(map(tuple, walkers.collect()))


def test_plan_partitions_cover_and_cost_least(star):
    plan = planner.plan_auto(star, density=500, limit=256, target=16)
    vps = sorted(planner.cut_vps(star, plan).collect(), key=lambda r: r.first_vid)
    assert vps[0].first_vid == 0 and vps[-1].last_vid == star.n_vertices - 1
    assert all(a.last_vid + 1 == b.first_vid for a, b in zip(vps, vps[1:]))
    assert all((r.n_vertices & (r.n_vertices - 1)) == 0 for r in vps[:-1]) and plan.weight <= 256
    for other in (planner.plan_uniform(star, "PS", 256, 500, 16), planner.plan_uniform(star, "DS", 256, 500, 16), planner.plan_manual(star, 64, 250, 256, 500, 16)):
        assert plan.cost_ps <= other.cost_ps


items = st.lists(st.lists(st.tuples(st.integers(0, 50), st.integers(0, 6)), min_size=1, max_size=4), min_size=1, max_size=4)


@settings(max_examples=150, deadline=None)
@given(items, st.integers(0, 16))
def test_knapsack_against_brute_force(classes, limit):
    try:
        want = mckp.brute_force(classes, limit)
    except ValueError:
        with pytest.raises(ValueError):
            mckp.solve_mckp(classes, limit)
        return
    cost, picks = mckp.solve_mckp(classes, limit)
    assert cost == want == sum(c[k][0] for c, k in zip(classes, picks)) and sum(c[k][1] for c, k in zip(classes, picks)) <= limit
    assert mckp.lower_bound(classes, limit) <= cost + 1e-6


def test_knapsack_with_negative_weights():
    assert mckp.solve_mckp([[(5, 3), (9, -1)], [(1, 2)]], 1, least_weight=-2) == (10, [1, 0])


def test_model_follows_the_published_shape():
    big = 1 << 14
    assert model.presample_cost(64, 64 * 1024, 250) < model.presample_cost(64, 64 * 16, 250)
    assert model.direct_cost(8, 8 * 512, 1000) < model.direct_cost(big, big * 512, 1000)
    assert model.presample_cost(4096, 4096 * 512, 1000) < model.direct_cost(4096, 4096 * 512, 1000)
    assert model.direct_cost(64, 64, 1000, "regular") < model.direct_cost(64, 64, 1000)


def test_published_figures_agree_with_each_other():
    assert abs(36.7e-9 * 720.24e6 * 10 * 80 / 24 - 881) < 1
    assert abs(16.8 + 5.3 + 60.5 + 307.1 - 389.7) < 0.1 and abs(2.0 + 0.7 + 1.4 + 12.1 - 16.2) < 0.1
    assert abs(389.7 / 0.882 / 32.4 - 13.6) < 0.1 and abs(measures.io_demand(57_500_000_000, 80, 881) / 1e9 - 5.2) < 0.1


def test_cache_simulator_by_hand():
    sim = measures.CacheSimulator((128, 256, 512)).run(np.array([0, 64, 0, 128, 64, 0]))
    assert sim.hits == [1, 2, 0] and sim.misses == [5, 3, 3]


def test_generators_are_uniform():
    for draws in (mix32(np.arange(200_000), np.full(200_000, 3)), np.concatenate([XorShiftStar(1, 2000).draws() for _ in range(1)]), Twister(1, 200_000).draws()):
        counts = np.bincount((draws * np.uint64(16) >> np.uint64(32)).astype(int), minlength=16)
        assert ((counts - len(draws) / 16) ** 2 / (len(draws) / 16)).sum() < 15 + 6 * np.sqrt(30)


def test_replicas_come_without_rows_on_the_driver(spark, star, monkeypatch):
    """The driver takes compressed blocks, never a row for each arc; a graph over the limit is walked over its parts."""
    want = kernels.Csr.build(*(np.array([r[c] for r in star.edges.select("src", "dst").collect()]) for c in ("src", "dst")), star.n_vertices)
    monkeypatch.setattr(type(star.edges), "toPandas", lambda _: pytest.fail("a row for each arc"))
    star.made.pop("csr", None)
    got = kernels.collect_csr(star)
    assert (got.offsets == want.offsets).all() and (got.targets == want.targets).all()
    monkeypatch.setattr(kernels, "SHARED_BYTES", 10)
    monkeypatch.setattr(kernels, "shared_csr", lambda _: pytest.fail("over the limit"))
    monkeypatch.setattr(baselines, "shared_csr", kernels.shared_csr)
    start, arcs = walk.init_by_vertex(star), {(r.src, r.dst) for r in star.edges.collect()}
    paths = steps_of(walk.walk(star, start, 2))
    assert steps_of(kernels.walk_replicated(star, start, 2)) == steps_of(baselines.path_at_once(star, start, 2)) == paths
    for rng in ("xorshift", "twister"):
        rows = kernels.walk_replicated(star, start, 2, rng=rng).steps.collect()
        assert len(rows) == 3 * 3001 and {(r.src, r.vid) for r in rows if r.step} <= arcs
        assert len({r.vid for r in rows if r.step == 2}) > 1500


def test_path_at_once_ends_a_walk_before_the_next_one():
    class Seen:
        def __init__(self, numbers):
            self.numbers, self.at = numbers, []

        def __getitem__(self, i):
            self.at.append(int(i))
            return self.numbers[i]

    ring = np.arange(1, 7) % 6
    targets = Seen(ring)
    stops = baselines.whole_paths(np.arange(6), np.arange(1, 7), targets, np.array([7, 8]), np.array([0, 3]), 4)
    assert stops.T.tolist() == [[0, 1, 2, 3, 4], [3, 4, 5, 0, 1]]
    assert targets.at == [0, 1, 2, 3, 3, 4, 5, 0]


def test_path_at_once_over_a_large_graph_is_no_walk_by_steps(spark, tiny, star, monkeypatch):
    """Over the limit of replicas too a task goes a whole path at once: no round for each step, no replica, no rows on the driver."""
    graphs = tiny, star, ordering.ordered_graph(spark, SF, "part_to_supplier")
    starts = [walk.init_by_vertex(tiny, 5), walk.init_by_vertex(star), graphs[2].vertices.select(F.col("vid").alias("wid"), "vid")]
    small = [steps_of(baselines.path_at_once(g, s, 4)) for g, s in zip(graphs, starts, strict=True)]
    monkeypatch.setattr(kernels, "SHARED_BYTES", 10)
    for owner, name in ((kernels, "walk_partitioned"), (planned, "walk_blocks"), (kernels, "shared_csr"), (baselines, "shared_csr"), (kernels, "collect_csr")):
        monkeypatch.setattr(owner, name, lambda *_, name=name, **__: pytest.fail(name))
    for g, s, want in zip(graphs, starts, small, strict=True):
        assert steps_of(baselines.path_at_once(g, s, 4)) == want
    monkeypatch.setattr(baselines, "WALKERS", 3)
    assert steps_of(baselines.path_at_once(tiny, starts[0], 4)) == small[0]
    assert baselines.path_at_once(tiny, starts[0].limit(0), 4).steps.isEmpty()


def test_replica_limit_and_episodes(tiny):
    with pytest.raises(ValueError):
        kernels.collect_csr(tiny, limit=10)
    assert planner.episodes(10, 4) == [(0, 4), (4, 8), (8, 10)]
    assert planner.walkers_that_fit(100, 1000, 80) == 100 and planner.walkers_that_fit(600, 1000, 80) == 0


@pytest.fixture(scope="module")
def tables():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


def plain(v):
    return round(float(v), 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", [n for n in ORACLES if not n.startswith(("stream_", "io_", "graph_size", "degree_buckets_c"))])
def test_twins(spark, tables, name):
    df, rel = QUERIES[name](spark, SF), tables.sql(ORACLES[name])
    columns = sorted(df.columns)
    assert columns == sorted(rel.columns)
    got = sorted((str(tuple(plain(r[c]) for c in columns)) for r in df.collect()))
    want = sorted((str(tuple(plain(r[rel.columns.index(c)]) for c in columns)) for r in rel.fetchall()))
    assert got == want


@pytest.mark.parametrize("name", ["walk_second_order_exact", "walk_second_order_rejection"])
def test_second_order_walkers_start_on_every_vertex(spark, name):
    starts = {r.vid for r in QUERIES[name](spark, SF).where("step = 0").collect()}
    assert starts == {r.vid for r in ordering.ordered_graph(spark, SF, "copurchase").vertices.where("deg > 0").collect()}


@pytest.mark.parametrize("name", [n for n in QUERIES if n.startswith(("stream_", "io_"))])
def test_streams_and_formats(spark, tables, name):
    df = QUERIES[name](spark, SF)
    assert df.count() == len(tables.sql(ORACLES[name]).fetchall())


@pytest.mark.parametrize("name", ["density_by_mode", "episode_plan", "fn_hash_mix32", "model_profile", "state_footprint", "udf_scalar_arrow"])
def test_queries_read_a_given_table(spark, name):
    assert any(f"{SF}/lineitem" in f for f in QUERIES[name](spark, SF).inputFiles())


def test_experiments_give_rows_for_all_they_compare(spark):
    rows = experiments.overall(spark, SF, 2, n_steps=2, per_vertex=1, repeats=1, graphs=("page_paths",))
    assert {r["kind"] for r in rows} >= {"replicated", "planned", "slots", "baseline_step_sync", "baseline_path_at_once"} and all(r["speedup"] > 0 for r in rows)
    assert len(experiments.second_order_overall(spark, SF, 2, 2, graphs=("page_paths",))) == 3
    shares = experiments.stage_breakdown(spark, SF, graphs=("page_paths",))
    assert all(abs(r["sample_pct"] + r["shuffle_pct"] + r["other_pct"] - 100) < 0.5 for r in shares)
    assert {r["plan"] for r in experiments.plans(spark, SF, graphs=("page_paths",), n_steps=1)} == {"auto", "uniform PS", "uniform DS", "manual"}
    rows = experiments.sensitivity(degrees=(16, 64), levels={"L1": 1 << 13})
    assert len(rows) == 4 and all(r["direct_ns"] > 0 and r["presample_ns"] > 0 for r in rows)
    assert experiments.profile_cost(1.0, 4.0) == {"seconds": 1.0, "walk_pct": 25.0}


def test_a_measured_profile_plans(spark, tiny, tmp_path):
    path = experiments.profile_machine(spark, str(tmp_path / "profile"), degrees=(1, 16), levels={"L1": 1 << 10, "L2": 1 << 12})
    plan = planner.plan_auto(tiny, 1000, 16, target=4, profile=spark.read.parquet(path))
    assert plan.weight <= 16 and set(plan.policies) <= {"PS", "DS"}


def test_entry_point(spark):
    assert entry_point.entry(spark).count() > 0
    assert set(entry_point.oracle_sql()) <= set(entry_point.queries())
