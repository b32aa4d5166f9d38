"""Walks over slots: start, sample directly or from pre-sampled buffers, advance all walkers by one step at a time.

A slot table has one row for each arc with its place among the arcs of its source, in sorted buckets of (vertex, slot), so one
step is one equi-join: only walkers are exchanged, and the walkers of a hub spread over its slots. Each step is written once.
Draws depend on coordinates alone, so retries, plans and modes give the same walks.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.functions.rng import below, mix32_sql, with_mix32, with_wide_draw
from walkbatch.operators.ordering import OrderedGraph
from walkbatch.sources.tables import StepTable, cut, cut_bucketed

START_SEED, STOP_SEED, PRESAMPLE_SEED = 101, 202, 303


def init_by_vertex(og: OrderedGraph, per_vertex: int = 1) -> DataFrame:
    """walkers(wid, vid, deg): per_vertex on each vertex that has an arc."""
    rows = og.vertices.where("deg > 0").select("vid", "deg", F.explode(F.sequence(F.lit(0), F.lit(per_vertex - 1))).alias("k"))
    return rows.select((F.col("vid") * per_vertex + F.col("k")).alias("wid"), "vid", "deg")


def init_random_vertex(spark: SparkSession, og: OrderedGraph, n: int) -> DataFrame:
    """n walkers on vertices drawn alike."""
    rows = with_mix32(spark.range(n).withColumnRenamed("id", "wid"), "h", F.col("wid"), F.lit(0), START_SEED)
    return rows.withColumn("vid", below(F.col("h"), F.lit(og.n_vertices))).join(og.vertices.select("vid", "deg"), "vid").select("wid", "vid", "deg")


def init_by_edge(spark: SparkSession, og: OrderedGraph, n: int) -> DataFrame:
    """n walkers at the sources of arcs drawn alike: a range lookup in running degree sums, as an equi-join on buckets.

    A bucket holds up to 4096 arcs' worth of the running sum, so both sides meet in few rows; vertices that span buckets are
    listed in each.
    """
    width = 4096
    total = W.orderBy("group").rowsBetween(W.unboundedPreceding, -1)
    group = F.shiftright("vid", 12)
    sums = og.vertices.groupBy(group.alias("group")).agg(F.sum("deg").alias("d")).select(F.col("group").alias("g"), F.coalesce(F.sum("d").over(total), F.lit(0)).alias("base"))
    inside = F.sum("deg").over(W.partitionBy("group").orderBy("vid")) - F.col("deg")
    ranges = og.vertices.where("deg > 0").withColumn("group", group).withColumn("inside", inside).join(sums, F.col("group") == F.col("g"))
    ranges = ranges.select("vid", "deg", (F.col("base") + F.col("inside")).alias("low"))
    ranges = ranges.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor((F.col("low") + F.col("deg") - 1) / width))))
    rows = with_mix32(spark.range(n).withColumnRenamed("id", "wid"), "h", F.col("wid"), F.lit(0), START_SEED)
    rows = rows.withColumn("arc", below(F.col("h"), F.lit(og.n_edges))).withColumn("bucket", F.floor(F.col("arc") / width))
    return rows.join(ranges, "bucket").where("arc >= low and arc < low + deg").select("wid", "vid", "deg")


def init_from_sources(og: OrderedGraph, sources: DataFrame, per_source: int) -> DataFrame:
    """per_source walkers on each vid of sources."""
    rows = sources.join(og.vertices.select("vid", "deg"), "vid").select("vid", "deg", F.explode(F.sequence(F.lit(0), F.lit(per_source - 1))).alias("k"))
    return rows.select((F.col("vid") * per_source + F.col("k")).alias("wid"), "vid", "deg")


Law = Callable[[DataFrame, OrderedGraph, int, int], DataFrame]


def draw(walkers: DataFrame, step: int, seed: int, wide: bool = False) -> DataFrame:
    return (with_wide_draw if wide else with_mix32)(walkers, "h", F.col("wid"), F.lit(step), seed)


def direct_sample(walkers: DataFrame, og: OrderedGraph, step: int, seed: int = 1, wide: bool = False) -> DataFrame:
    """One uniform step. A vertex of degree 1 needs no draw: its slot is 0 for any h."""
    rows = draw(walkers, step, seed, wide).withColumn("slot", below(F.col("h"), F.col("deg"))).withColumnRenamed("vid", "src").drop("deg", "h")
    return rows.join(og.slots.select("src", "slot", "dst", "dst_deg"), ["src", "slot"]).withColumnsRenamed({"dst": "vid", "dst_deg": "deg"}).drop("slot")


def weighted_slots(og: OrderedGraph) -> tuple[DataFrame, DataFrame]:
    """totals(src, total, width), and ranges(src, cell, dst, dst_deg, low, weight): arcs listed under each cell of `width` that
    their interval of the source's running weight meets.

    A source has as many cells as arcs, so there are at most two rows an arc, and a point's cell has two arcs on average.
    """
    if "weighted" not in og.made:
        totals = cut(og.slots.groupBy("src").agg(F.sum("weight").alias("total"), F.greatest(F.lit(1), F.ceil(F.sum("weight") / F.count("*"))).cast("long").alias("width")))
        cells = F.sequence(F.floor(F.col("low") / F.col("width")), F.floor((F.col("low") + F.col("weight") - 1) / F.col("width")))
        ranges = og.slots.join(totals, "src").where("weight > 0").select("src", F.explode(cells).alias("cell"), "dst", "dst_deg", "low", "weight")
        og.made["weighted"] = totals, cut_bucketed(ranges, og.n_edges >> 20, "src", "cell")
    return og.made["weighted"]


def by_weight(rows: DataFrame, og: OrderedGraph) -> DataFrame:
    """rows(..., src, h) with the arc whose interval of the source's running weight holds the draw: dst and dst_deg."""
    totals, ranges = weighted_slots(og)
    rows = rows.join(totals, "src").withColumn("point", below(F.col("h"), F.col("total"))).withColumn("cell", F.floor(F.col("point") / F.col("width")))
    return rows.join(ranges, ["src", "cell"]).where("point >= low and point < low + weight").drop("h", "total", "width", "point", "cell", "weight", "low")


def weighted_sample(walkers: DataFrame, og: OrderedGraph, step: int, seed: int = 1, wide: bool = False) -> DataFrame:
    """One step by arc weights, some two rows a walker whatever the degree."""
    rows = draw(walkers, step, seed, wide).withColumnRenamed("vid", "src").drop("deg")
    return by_weight(rows, og).withColumnsRenamed({"dst": "vid", "dst_deg": "deg"})


@dataclass
class WalkRun:
    """steps(wid, step, vid, deg), step 0 the start; src too where step > 0."""

    steps: DataFrame
    n_steps: int


def begin(start: DataFrame) -> DataFrame:
    """The rows of step 0."""
    return start.select("wid", F.lit(None).cast("long").alias("src"), "vid", "deg")


def walk(og: OrderedGraph, start: DataFrame, n_steps: int, seed: int = 1, law: Law = direct_sample, stop: float | None = None, on_sink: str = "stop") -> WalkRun:
    """Fixed steps, or up to n_steps with a chance `stop` to end before each; sinks stop, restart at the start, or stay."""
    home = start.select(F.col("wid").alias("w"), F.col("vid").alias("home"), F.col("deg").alias("home_deg")) if on_sink == "restart" else None
    table = StepTable(og.vertices.sparkSession)
    now = table.add(begin(start), 0)
    for step in range(1, n_steps + 1):
        now = now.select("wid", "vid", "deg")
        if stop is not None:
            now = with_mix32(now, "h", F.col("wid"), F.lit(step), STOP_SEED).where(F.col("h") >= int(stop * (1 << 32))).drop("h")
        stuck = now.where("deg = 0")
        moved = law(now.where("deg > 0"), og, step, seed)
        if on_sink == "stay":
            moved = moved.unionByName(stuck.withColumn("src", F.col("vid")))
        elif on_sink == "restart":
            back = stuck.join(home, F.col("wid") == F.col("w")).select("wid", F.col("vid").alias("src"), F.col("home").alias("vid"), F.col("home_deg").alias("deg"))
            moved = moved.unionByName(back)
        now = table.add(moved.select("wid", "src", "vid", "deg"), step)
    return WalkRun(table.all(), n_steps)


def walk_episodes(og: OrderedGraph, start: DataFrame, total: int, fits: int, n_steps: int, run: Callable[..., WalkRun] = walk, **options: object) -> WalkRun:
    """Walkers 0 to total in ranges of `fits` ids, one range after the other, where memory or disk holds no more at once."""
    steps = None
    for low, high in episodes(total, fits):
        more = run(og, start.where((F.col("wid") >= low) & (F.col("wid") < high)), n_steps, **options).steps
        steps = more if steps is None else steps.unionByName(more)
    return WalkRun(steps, n_steps)


def episodes(total: int, fits: int) -> list[tuple[int, int]]:
    """Ranges of walker ids, each of which fits."""
    if fits < 1:
        raise ValueError("no walker fits")
    return [(a, min(total, a + fits)) for a in range(0, total, fits)]


HISTORY_SEED = 505


def remembering_walk(og: OrderedGraph, start: DataFrame, n_steps: int, order: int = 2, tries: int = 4, seed: int = 1) -> WalkRun:
    """A walk of higher order: of `tries` uniform proposals a step, the first that is none of the last `order` stops, else the last.

    Walkers carry those stops in an array. steps has a column `history` too, the latest stop first.
    """
    table = StepTable(og.vertices.sparkSession)
    now = table.add(begin(start).withColumn("history", F.array(F.col("vid"))), 0)
    for step in range(1, n_steps + 1):
        rows = now.where("deg > 0").select("wid", F.col("vid").alias("src"), "deg", "history", F.explode(F.array(*map(F.lit, range(tries)))).alias("try"))
        rows = with_mix32(rows, "h", F.col("wid"), F.lit(step * 64) + F.col("try"), HISTORY_SEED + seed).withColumn("slot", below(F.col("h"), F.col("deg")))
        rows = rows.join(og.slots.select("src", "slot", "dst", "dst_deg"), ["src", "slot"])
        old = F.array_contains("history", F.col("dst")) & (F.col("try") < tries - 1)
        best = F.min(F.struct(old.alias("old"), "try", "src", "dst", "dst_deg", "history")).alias("b")
        moved = rows.groupBy("wid").agg(best).select("wid", "b.src", F.col("b.dst").alias("vid"), F.col("b.dst_deg").alias("deg"), F.slice(F.concat(F.array("b.dst"), "b.history"), 1, order).alias("history"))
        now = table.add(moved, step)
    return WalkRun(table.all(), n_steps)


def remembering_sql(graph_ctes: str, start: str, n_steps: int, order: int = 2, tries: int = 4, seed: int = 1) -> str:
    """CTEs m0.. and w(wid, step, src, vid, deg) of the same walk."""
    ctes = [f"m0 AS MATERIALIZED (SELECT wid, NULL::BIGINT AS src, vid, deg, [vid] AS history FROM ({start}))"]
    for i in range(1, n_steps + 1):
        drawn = f"SELECT *, {mix32_sql('h', 'wid', f'{i * 64} + t', HISTORY_SEED + seed)} FROM m{i - 1}, range({tries}) r(t) WHERE deg > 0"
        arcs = f"SELECT y.wid, y.vid AS stop, y.history, y.t, sl.dst, sl.dd, (list_contains(y.history, sl.dst) AND y.t < {tries - 1}) AS old FROM ({drawn}) y JOIN sl ON sl.src = y.vid AND sl.slot = (y.h * y.deg) >> 32"
        ctes.append(f"m{i} AS MATERIALIZED (SELECT wid, stop AS src, dst AS vid, dd AS deg, list_concat([dst], history)[1:{order}] AS history FROM ({arcs}) QUALIFY row_number() OVER (PARTITION BY wid ORDER BY old, t) = 1)")
    union = " UNION ALL ".join(f"SELECT wid, {i} AS step, src, vid, deg FROM m{i}" for i in range(n_steps + 1))
    return f"{graph_ctes}, {', '.join(ctes)}, w AS ({union})"


def paths(run: WalkRun) -> DataFrame:
    """(wid, path): vertices in the order of steps."""
    rows = run.steps.groupBy("wid").agg(F.array_sort(F.collect_list(F.struct("step", "vid"))).alias("s"))
    return rows.select("wid", F.transform("s", lambda x: x["vid"]).alias("path"))


def sampled_edges(run: WalkRun) -> DataFrame:
    """(wid, step, src, dst) of each move."""
    return run.steps.where("step > 0").select("wid", "step", "src", F.col("vid").alias("dst"))


def walk_sql(graph_ctes: str, start: str, n_steps: int, seed: int = 1, weighted: bool = False, stop: float | None = None, on_sink: str = "stop") -> str:
    """CTE w(wid, step, src, vid, deg) of the same walk in DuckDB. start: a query for (wid, vid, deg)."""
    keep = ""
    inner = f"SELECT *, {mix32_sql('h', 'wid', 'step + 1', seed)}"
    if stop is not None:
        inner = f"SELECT *, {mix32_sql('q', 'wid', 'step + 1', STOP_SEED)}, {mix32_sql('h', 'wid', 'step + 1', seed)}"
        keep = f"AND y.q >= {int(stop * (1 << 32))}"
    home = ", wid AS hw, vid AS home, deg AS hd" if on_sink == "restart" else ""
    carry = ", y.hw, y.home, y.hd" if on_sink == "restart" else ""
    if weighted:
        move = "JOIN sl ON sl.src = y.vid AND (y.h * (SELECT sum(weight) FROM sl t WHERE t.src = y.vid)::BIGINT) >> 32 >= sl.low AND (y.h * (SELECT sum(weight) FROM sl t WHERE t.src = y.vid)::BIGINT) >> 32 < sl.low + sl.weight"
    else:
        move = "JOIN sl ON sl.src = y.vid AND sl.slot = (y.h * y.deg) >> 32"
    new = "sl.dst, sl.dd"
    if on_sink in ("stay", "restart"):
        to = ("y.vid", "y.deg") if on_sink == "stay" else ("y.home", "y.hd")
        move = move.replace("JOIN", "LEFT JOIN", 1)
        new = f"CASE WHEN y.deg = 0 THEN {to[0]} ELSE sl.dst END, CASE WHEN y.deg = 0 THEN {to[1]} ELSE sl.dd END"
    return f"""{graph_ctes},
w0 AS MATERIALIZED ({start}),
w AS (SELECT wid, 0 AS step, NULL::BIGINT AS src, vid, deg{home} FROM w0
  UNION ALL SELECT y.wid, y.step + 1, y.vid, {new}{carry} FROM ({inner} FROM w WHERE step < {n_steps}) y {move} WHERE true {keep})"""


def start_sql(how: str, n: int | None = 1) -> str:
    """Query for (wid, vid, deg): n walkers a vertex, or n drawn by arc or by vertex, as many as vertices where n is None."""
    wids = "(SELECT vid AS wid FROM v)" if n is None else f"range({n}) r(wid)"
    if how == "vertex":
        return f"SELECT vid * {n} + k AS wid, vid, deg FROM v, range({n}) r(k) WHERE deg > 0"
    if how == "edge":
        return f"""SELECT wid, vid, deg FROM (SELECT *, (h * (SELECT count(*) FROM sl)) >> 32 AS arc FROM (SELECT wid, {mix32_sql('h', 'wid', '0', START_SEED)} FROM {wids}))
          JOIN (SELECT *, sum(deg) OVER (ORDER BY vid) - deg AS low FROM v WHERE deg > 0) ON arc >= low AND arc < low + deg"""
    if how == "random":
        return f"SELECT wid, v.vid, v.deg FROM (SELECT wid, {mix32_sql('h', 'wid', '0', START_SEED)} FROM {wids}) JOIN v ON v.vid = (h * (SELECT count(*) FROM v)) >> 32"
    raise ValueError(how)


def presample_step(walkers: DataFrame, cursors: DataFrame, og: OrderedGraph, seed: int = PRESAMPLE_SEED, salts: int = 1, weighted: bool = False) -> tuple[DataFrame, DataFrame]:
    """One step of walkers on pre-sampling vertices, from buffers of deg samples a vertex, drawn when first needed.

    A walker's ordinal at its vertex is the cursor plus its rank by wid; the sample is a pure function of (vertex, ordinal),
    so a buffer is state that can be computed again: epoch ordinal div deg, slot ordinal mod deg. With salts > 1 a vertex has
    that many sub-buffers by wid, so a hub's walkers are ranked in several tasks. Samples are uniform, or by arc weights.
    Returns walkers and cursors(src, salt, used).
    """
    rows = walkers.withColumnRenamed("vid", "src").withColumn("salt", F.pmod("wid", F.lit(salts)))
    rank = F.row_number().over(W.partitionBy("src", "salt").orderBy("wid")) - 1
    rows = rows.withColumn("rank", rank).join(cursors, ["src", "salt"], "left").withColumn("ordinal", F.coalesce("used", F.lit(0)) + F.col("rank"))
    used = rows.groupBy("src", "salt").agg((F.max("ordinal") + 1).alias("used"))
    cursors = cursors.join(used.select("src", "salt"), ["src", "salt"], "left_anti").unionByName(used)
    rows = with_mix32(rows, "h", F.col("src"), F.col("ordinal") * salts + F.col("salt"), seed)
    if weighted:
        moved = by_weight(rows.select("wid", "src", "h"), og)
    else:
        rows = rows.withColumn("slot", below(F.col("h"), F.col("deg")))
        moved = rows.select("wid", "src", "slot").join(og.slots.select("src", "slot", "dst", "dst_deg"), ["src", "slot"])
    return moved.select("wid", "src", F.col("dst").alias("vid"), F.col("dst_deg").alias("deg")), cursors


def presampled_walk(og: OrderedGraph, start: DataFrame, n_steps: int, policy: Column | None = None, seed: int = 1, salts: int = 1, weighted: bool = False) -> tuple[WalkRun, DataFrame]:
    """A walk where vertices that satisfy `policy` (all, by default) pre-sample and the others sample directly; and cursors."""
    spark = og.vertices.sparkSession
    cursors = spark.createDataFrame([], "src long, salt long, used long")
    table = StepTable(spark)
    now = table.add(begin(start), 0)
    for step in range(1, n_steps + 1):
        here = now.select("wid", "vid", "deg").where("deg > 0")
        buffered = here if policy is None else here.where(policy)
        moved, cursors = presample_step(buffered, cursors, og, salts=salts, weighted=weighted)
        if policy is not None:
            law = weighted_sample if weighted else direct_sample
            moved = moved.unionByName(law(here.where(~policy), og, step, seed).select("wid", "src", "vid", "deg"))
        now = table.add(moved.select("wid", "src", "vid", "deg"), step)
        cursors = cut(cursors)
    return WalkRun(table.all(), n_steps), cursors


def presampled_sql(graph_ctes: str, start: str, n_steps: int, policy: str = "true", seed: int = 1, weighted: bool = False) -> str:
    """CTEs p0.. and w(wid, step, src, vid, deg), u(src, used): the same walk, one CTE a step."""
    ctes = [f"p0 AS MATERIALIZED (SELECT wid, NULL::BIGINT AS src, vid, deg FROM ({start}))", "u0 AS (SELECT 0::BIGINT AS src, 0::BIGINT AS used WHERE false)"]
    for i in range(1, n_steps + 1):
        ranked = f"""SELECT p.wid, p.vid AS s, p.deg AS d, ({policy}) AS buffered, {i} AS step,
          coalesce(u.used, 0) + row_number() OVER (PARTITION BY p.vid ORDER BY p.wid) - 1 AS ordinal FROM p{i - 1} p LEFT JOIN u{i - 1} u ON u.src = p.vid WHERE p.deg > 0"""
        drawn = f"SELECT *, {mix32_sql('hp', 's', 'ordinal', PRESAMPLE_SEED)}, {mix32_sql('hd', 'wid', 'step', seed)} FROM ({ranked})"
        h = "CASE WHEN buffered THEN hp ELSE hd END"
        hit = f"sl.slot = ({h} * d) >> 32"
        if weighted:
            point = f"({h} * (SELECT sum(weight) FROM sl t WHERE t.src = r.s)::BIGINT) >> 32"
            hit = f"{point} >= sl.low AND {point} < sl.low + sl.weight"
        ctes.append(f"p{i} AS MATERIALIZED (SELECT r.wid, r.s AS src, sl.dst AS vid, sl.dd AS deg FROM ({drawn}) r JOIN sl ON sl.src = r.s AND {hit})")
        ctes.append(f"u{i} AS MATERIALIZED (SELECT src, sum(n)::BIGINT AS used FROM (SELECT src, used AS n FROM u{i - 1} UNION ALL SELECT p.src, count(*) FROM p{i} p JOIN v ON v.vid = p.src WHERE {policy.replace('p.', 'v.')} GROUP BY p.src) GROUP BY src)")
    union = " UNION ALL ".join(f"SELECT wid, {i} AS step, src, vid, deg FROM p{i}" for i in range(n_steps + 1))
    return f"{graph_ctes}, {', '.join(ctes)}, w AS ({union}), u AS (SELECT * FROM u{n_steps})"
