"""Registered queries of the relational surface: one for each kind of operator, with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from walkbatch.operators.salted import salted_sum
from walkbatch.sources.graphs import arcs
from walkbatch.sources.tables import cut, read_edges, read_table, scratch_path, write_edges

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


class Tables:
    """The given tables by name: t.orders."""

    def __init__(self, spark: SparkSession, sf_dir: str) -> None:
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        if name not in TABLES:
            raise AttributeError(name)
        return read_table(self.spark, self.sf_dir, name)


def add(name: str, work: Callable[[Tables], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: work(Tables(spark, sf_dir))
    if sql:
        ORACLES[name] = sql


def money(c: str):
    return F.round(F.sum(F.col(c).cast("decimal(18,2)")).cast("double"), 2)


def money_sql(c: str) -> str:
    return f"round(sum({c}::DECIMAL(18,2))::DOUBLE, 2)"


C = F.col

# Projection and filter.
add("rel_scan_prune", lambda t: t.lineitem.where("l_quantity > 45").select("l_orderkey", "l_partkey"), "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity > 45")
add("rel_filters", lambda t: t.orders.where((C("o_totalprice") > 1000) & (C("o_custkey") % 3 == 0) | C("o_custkey").isNull()).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_totalprice > 1000 AND o_custkey % 3 = 0 OR o_custkey IS NULL")
add("rel_case", lambda t: t.part.select("p_partkey", F.when(C("p_size") < 10, "small").when(C("p_size") < 30, "medium").otherwise("large").alias("size")), "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS size FROM part")
add("rel_in_between_like", lambda t: t.part.where(C("p_size").between(5, 25) & C("p_size").isin(5, 7, 11, 13, 17, 19, 23) & C("p_type").like("%a%")).select("p_partkey", "p_type"), "SELECT p_partkey, p_type FROM part WHERE p_size BETWEEN 5 AND 25 AND p_size IN (5, 7, 11, 13, 17, 19, 23) AND p_type LIKE '%a%'")

# Joins.
_co = "SELECT o_orderkey, c_custkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"
_join = lambda hint: lambda t: t.orders.join(t.customer.hint(hint), C("o_custkey") == C("c_custkey")).select("o_orderkey", "c_custkey", "c_mktsegment")
add("join_inner_hash", _join("shuffle_hash"), _co)
add("join_sort_merge", _join("merge"), _co)
add("join_broadcast", lambda t: t.customer.join(F.broadcast(t.nation), C("c_nationkey") == C("n_nationkey")).select("c_custkey", "n_name"), "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
add("join_left_outer", lambda t: t.customer.join(t.orders, C("o_custkey") == C("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders")), "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
add("join_full_outer", lambda t: t.supplier.where("s_suppkey % 2 = 0").join(t.customer.where("c_custkey < 50"), C("s_suppkey") == C("c_custkey"), "full").select(F.coalesce("s_suppkey", F.lit(-1)).alias("s_suppkey"), F.coalesce("c_custkey", F.lit(-1)).alias("c_custkey")), "SELECT coalesce(s_suppkey, -1) AS s_suppkey, coalesce(c_custkey, -1) AS c_custkey FROM (SELECT * FROM supplier WHERE s_suppkey % 2 = 0) FULL JOIN (SELECT * FROM customer WHERE c_custkey < 50) ON s_suppkey = c_custkey")
add("join_semi", lambda t: t.part.join(t.lineitem.where("l_quantity > 49"), C("p_partkey") == C("l_partkey"), "left_semi").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 49)")
add("join_anti", lambda t: t.customer.join(t.orders, C("o_custkey") == C("c_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
add("join_cross", lambda t: t.region.crossJoin(F.broadcast(t.nation)).select("r_name", "n_name"), "SELECT r_name, n_name FROM region CROSS JOIN nation")


def _range_join(t: Tables) -> DataFrame:
    """Points in intervals as an equi-join on buckets of the axis, and the exact condition after it."""
    wide = t.part.select("p_partkey", (C("p_partkey") * 5).alias("low"), (C("p_partkey") * 5 + C("p_size")).alias("high"))
    wide = wide.withColumn("bucket", F.explode(F.sequence(F.floor(C("low") / 64), F.floor(C("high") / 64))))
    points = t.orders.select("o_orderkey", F.floor(C("o_orderkey") / 64).alias("bucket"))
    return points.join(wide, "bucket").where("o_orderkey >= low and o_orderkey < high").select("o_orderkey", "p_partkey")


add("join_range", _range_join, "SELECT o_orderkey, p_partkey FROM orders JOIN part ON o_orderkey >= p_partkey * 5 AND o_orderkey < p_partkey * 5 + p_size")


def _asof_join(t: Tables) -> DataFrame:
    """Each purchase-like event and the last view-like one before it: a union and a running last value by user."""
    e = t.events.select("event_id", "user_id", "ts", "event_type")
    order = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    seen = F.last(F.when(C("event_type") == "view", C("event_id")), ignorenulls=True).over(order)
    return e.withColumn("view_id", seen).where("event_type <> 'view'").select("event_id", "view_id").where("view_id is not null")


add("join_asof", _asof_join, "SELECT event_id, view_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_id FROM events) WHERE event_type <> 'view' AND view_id IS NOT NULL")
add(
    "join_interval",
    lambda t: t.events.alias("a").join(t.events.alias("b"), (C("a.user_id") == C("b.user_id")) & (C("b.ts") > C("a.ts")) & (C("b.ts") <= C("a.ts") + F.expr("INTERVAL 1 HOUR"))).select(C("a.event_id").alias("first_id"), C("b.event_id").alias("then_id")),
    "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
)
add("join_self", lambda t: t.nation.alias("a").join(t.nation.alias("b"), (C("a.n_regionkey") == C("b.n_regionkey")) & (C("a.n_nationkey") < C("b.n_nationkey"))).select(C("a.n_name").alias("a"), C("b.n_name").alias("b")), "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")


def _lateral(t: Tables) -> DataFrame:
    t.customer.createOrReplaceTempView("wb_customer")
    t.nation.createOrReplaceTempView("wb_nation")
    return t.spark.sql("SELECT n_name, l.customers FROM wb_nation n, LATERAL (SELECT count(*) AS customers FROM wb_customer c WHERE c.c_nationkey = n.n_nationkey) l")


add("join_lateral", _lateral, "SELECT n_name, count(c_custkey) AS customers FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY n_nationkey, n_name")
_odd = lambda: F.when(C("l_linenumber") % 2 == 0, C("l_linenumber"))
add("join_null_safe", lambda t: t.lineitem.select(_odd().alias("a")).distinct().join(t.lineitem.select(_odd().alias("b")).distinct(), C("a").eqNullSafe(C("b"))).select(F.coalesce("a", F.lit(-1)).alias("a"), F.coalesce("b", F.lit(-1)).alias("b")), "SELECT coalesce(x.a, -1) AS a, coalesce(y.a, -1) AS b FROM (SELECT DISTINCT CASE WHEN l_linenumber % 2 = 0 THEN l_linenumber END AS a FROM lineitem) x JOIN (SELECT DISTINCT CASE WHEN l_linenumber % 2 = 0 THEN l_linenumber END AS a FROM lineitem) y ON x.a IS NOT DISTINCT FROM y.a")

# Aggregation.
add("agg_basic", lambda t: t.lineitem.groupBy("l_linenumber").agg(F.count("*").alias("n"), money("l_extendedprice").alias("price"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("mean")), f"SELECT l_linenumber, count(*) AS n, {money_sql('l_extendedprice')} AS price, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 6) AS mean FROM lineitem GROUP BY 1")
add("agg_distinct", lambda t: t.lineitem.groupBy("l_linenumber").agg(F.countDistinct("l_partkey").alias("parts")), "SELECT l_linenumber, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1")
add("agg_having", lambda t: t.orders.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 12"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
_geo = lambda t: t.customer.join(F.broadcast(t.nation), C("c_nationkey") == C("n_nationkey")).join(F.broadcast(t.region), C("n_regionkey") == C("r_regionkey"))
_geo_sql = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
add("agg_rollup", lambda t: _geo(t).rollup("r_name", "n_name").agg(F.count("*").alias("n")), f"SELECT r_name, n_name, count(*) AS n {_geo_sql} GROUP BY ROLLUP (r_name, n_name)")
add("agg_cube", lambda t: _geo(t).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n")), f"SELECT r_name, c_mktsegment, count(*) AS n {_geo_sql} GROUP BY CUBE (r_name, c_mktsegment)")
add("agg_grouping_sets", lambda t: _geo(t).groupingSets([[C("r_name")], [C("c_mktsegment")]], "r_name", "c_mktsegment").agg(F.count("*").alias("n")), f"SELECT r_name, c_mktsegment, count(*) AS n {_geo_sql} GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
add("agg_pivot", lambda t: t.events.groupBy("user_id").pivot("event_type", ["view", "click", "purchase"]).agg(F.count("event_id")).na.fill(0), "SELECT user_id, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
add("agg_filter_clause", lambda t: t.events.groupBy("user_id").agg(F.count_if(C("event_type") == "click").alias("clicks"), F.round(F.sum(F.when(C("value") > 50, C("value"))), 4).alias("large")), "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, round(sum(value) FILTER (value > 50), 4) AS large FROM events GROUP BY 1")
add("agg_ordered_collect", lambda t: t.events.groupBy("user_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id"))), lambda x: x["event_id"].cast("string")), ",").alias("events")), "SELECT user_id, string_agg(event_id::VARCHAR, ',' ORDER BY ts, event_id) AS events FROM events GROUP BY 1")
add("agg_salted", lambda t: salted_sum(t.lineitem.select((C("l_linenumber") % 2).alias("k"), C("l_partkey").alias("v")), "k", "v"), "SELECT l_linenumber % 2 AS k, sum(l_partkey)::BIGINT AS v FROM lineitem GROUP BY 1")
add("agg_statistics", lambda t: t.lineitem.agg(F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.percentile("l_quantity", 0.5), 6).alias("median")), "SELECT round(stddev(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, round(quantile_cont(l_quantity, 0.5), 6) AS median FROM lineitem")
add("agg_approx_distinct", lambda t: t.lineitem.agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
add("agg_approx_percentile", lambda t: t.lineitem.agg(F.percentile_approx("l_extendedprice", [0.25, 0.5, 0.75], 10000).alias("quartiles")))
add("agg_count_min_sketch", lambda t: t.lineitem.agg(F.hex(F.count_min_sketch("l_linenumber", F.lit(0.01), F.lit(0.99), F.lit(1))).alias("sketch")))
add("agg_histogram", lambda t: t.lineitem.agg(F.histogram_numeric("l_quantity", F.lit(8)).alias("h")).select(F.size("h").cast("long").alias("bars")))

# Windows.
_by_user = lambda: W.partitionBy("user_id").orderBy("ts", "event_id")
_bu = "PARTITION BY user_id ORDER BY ts, event_id"
add("win_rank_family", lambda t: t.conversations.select("conv_id", "turn", F.rank().over(w := W.partitionBy("role").orderBy("turn")).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c")).select("conv_id", "turn", C("r").cast("long").alias("r"), C("d").cast("long").alias("d"), "p", "c"), "SELECT conv_id, turn, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM conversations WINDOW w AS (PARTITION BY role ORDER BY turn)")
add("win_ntile", lambda t: t.orders.withColumn("b", C("o_custkey") % 16).select("o_orderkey", F.ntile(4).over(W.partitionBy("b").orderBy("o_totalprice", "o_orderkey")).cast("long").alias("q")), "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_custkey % 16 ORDER BY o_totalprice, o_orderkey) AS q FROM orders")
add("win_lag_lead", lambda t: t.events.select("event_id", F.coalesce(F.lag("event_id").over(_by_user()), F.lit(-1)).alias("before"), F.coalesce(F.lead("event_id").over(_by_user()), F.lit(-1)).alias("after")), f"SELECT event_id, coalesce(lag(event_id) OVER ({_bu}), -1) AS before, coalesce(lead(event_id) OVER ({_bu}), -1) AS after FROM events")
add("win_running_sum", lambda t: t.events.select("event_id", F.count("*").over(_by_user().rowsBetween(W.unboundedPreceding, 0)).alias("n"), F.round(F.sum("value").over(_by_user().rowsBetween(-2, 0)), 4).alias("last3")), f"SELECT event_id, count(*) OVER ({_bu} ROWS UNBOUNDED PRECEDING) AS n, round(sum(value) OVER ({_bu} ROWS 2 PRECEDING), 4) AS last3 FROM events")
add("win_range_frame", lambda t: t.lineitem.select("l_orderkey", "l_linenumber", "l_partkey", F.count("*").over(W.partitionBy("l_suppkey").orderBy("l_orderkey").rangeBetween(-50, 50)).alias("near")), "SELECT l_orderkey, l_linenumber, l_partkey, count(*) OVER (PARTITION BY l_suppkey ORDER BY l_orderkey RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS near FROM lineitem")
_whole = lambda: _by_user().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
add("win_first_last", lambda t: t.events.select("event_id", F.first("event_id").over(_whole()).alias("f"), F.last("event_id").over(_whole()).alias("l"), F.coalesce(F.nth_value("event_id", 2).over(_whole()), F.lit(-1)).alias("second")), f"SELECT event_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, coalesce(nth_value(event_id, 2) OVER w, -1) AS second FROM events WINDOW w AS ({_bu} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
add("win_topk_per_group", lambda t: t.orders.withColumn("r", F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_custkey", "o_orderkey"), "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")

# Sorts and sets.
add("sort_global", lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_totalprice"), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
add("topk", lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
add("limit_offset", lambda t: t.orders.orderBy("o_orderkey").offset(100).limit(20).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 100")
_pk, _lk = lambda t: t.part.select(C("p_partkey").alias("k")), lambda t: t.lineitem.where("l_quantity > 40").select(C("l_partkey").alias("k"))
_pks, _lks = "SELECT p_partkey AS k FROM part", "SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40"
add("set_union_all", lambda t: _pk(t).unionAll(_lk(t)), f"{_pks} UNION ALL {_lks}")
add("set_union", lambda t: _pk(t).union(_lk(t)).distinct(), f"{_pks} UNION {_lks}")
add("set_intersect", lambda t: _pk(t).intersect(_lk(t)), f"{_pks} INTERSECT {_lks}")
add("set_except", lambda t: _pk(t).subtract(_lk(t)), f"{_pks} EXCEPT {_lks}")
add("set_except_all", lambda t: _lk(t).exceptAll(_pk(t)), f"{_lks} EXCEPT ALL {_pks}")

# Functions.
add("fn_string", lambda t: t.documents.select("doc_id", F.char_length(F.lower("text")).cast("long").alias("n"), F.substring("text", 3, 10).alias("s"), F.concat_ws("-", "lang", "source").alias("c"), F.regexp_extract("text", "([a-z]+)", 1).alias("w"), F.translate("source", "src", "SRC").alias("t")), "SELECT doc_id, length(lower(text)) AS n, substring(text, 3, 10) AS s, concat_ws('-', lang, source) AS c, regexp_extract(text, '([a-z]+)', 1) AS w, translate(source, 'src', 'SRC') AS t FROM documents")
add("fn_date", lambda t: t.orders.select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m"), F.year("o_orderdate").cast("long").alias("y"), F.datediff(C("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("long").alias("d")), "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, year(o_orderdate) AS y, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS d FROM orders")
add("fn_math", lambda t: t.part.select("p_partkey", F.round(F.log2("p_retailprice"), 6).alias("l"), F.ceil(C("p_retailprice")).cast("long").alias("c"), F.floor(F.sqrt("p_retailprice")).cast("long").alias("s"), F.pmod(-C("p_partkey"), F.lit(7)).alias("m")), "SELECT p_partkey, round(log2(p_retailprice), 6) AS l, ceil(p_retailprice)::BIGINT AS c, floor(sqrt(p_retailprice))::BIGINT AS s, ((-p_partkey % 7) + 7) % 7 AS m FROM part")
add("fn_bitwise", lambda t: t.part.select("p_partkey", F.shiftleft(C("p_partkey"), 3).alias("l"), F.shiftright(C("p_partkey"), 2).alias("r"), C("p_partkey").bitwiseXOR(F.lit(255)).alias("x"), F.bit_count("p_partkey").cast("long").alias("b")), "SELECT p_partkey, p_partkey << 3 AS l, p_partkey >> 2 AS r, xor(p_partkey, 255) AS x, bit_count(p_partkey)::BIGINT AS b FROM part")
add("fn_array", lambda t: t.embeddings.select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(F.element_at("embedding", 2).cast("double"), 5).alias("second"), F.round(F.array_max("embedding").cast("double"), 5).alias("most"), F.size(F.slice("embedding", 3, 5)).cast("long").alias("cut")), "SELECT vec_id, len(embedding) AS n, round(embedding[2]::DOUBLE, 5) AS second, round(list_max(embedding)::DOUBLE, 5) AS most, len(embedding[3:7]) AS cut FROM embeddings")
add("fn_array_hof", lambda t: t.embeddings.select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x), F.lit(0.0), lambda a, x: a + x), 5).alias("sq"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.exists("embedding", lambda x: x > 2).alias("big")), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 5) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS pos, len(list_filter(embedding, lambda x: x > 2)) > 0 AS big FROM embeddings")
add("fn_map", lambda t: t.events.groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).alias("views"), F.size(F.map_filter("m", lambda k, v: v > 20)).cast("long").alias("frequent")), "SELECT user_id, coalesce(sum(n) FILTER (event_type = 'view'), 0)::BIGINT AS views, count(*) FILTER (n > 20) AS frequent FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1")
add("fn_json", lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("string").alias("k"), F.size(F.from_json("props", "map<string,string>")).cast("long").alias("keys")), "SELECT event_id, json_extract_string(props, '$.k') AS k, len(json_keys(props))::BIGINT AS keys FROM events")
add("fn_hash", lambda t: t.part.select("p_partkey", F.md5(C("p_brand")).alias("m"), F.sha2(C("p_brand"), 256).alias("s")), "SELECT p_partkey, md5(p_brand) AS m, sha256(p_brand) AS s FROM part")


# Formats: what was written comes back.
def _round_trip(format: str, **options: str) -> Callable[[Tables], DataFrame]:
    def run(t: Tables) -> DataFrame:
        edges = arcs(t.spark, t.sf_dir, "part_supplier").select(C("a").alias("src"), C("b").alias("dst"))
        return read_edges(t.spark, write_edges(edges, scratch_path(t.spark), format, **options), format, **options)

    return run


_edges_sql = "SELECT DISTINCT 2 * l_partkey::BIGINT AS src, 2 * l_suppkey::BIGINT + 1 AS dst FROM lineitem UNION SELECT DISTINCT 2 * l_suppkey::BIGINT + 1, 2 * l_partkey::BIGINT FROM lineitem"
for _f, _o in (("csv", {"header": "true"}), ("json", {}), ("orc", {}), ("parquet", {})):
    add(f"io_roundtrip_{_f}", _round_trip(_f, **_o), _edges_sql)


def _partitioned_steps(t: Tables) -> DataFrame:
    """A folder for each step; a filter on the step reads one."""
    from walkbatch.operators.ordering import ordered_graph
    from walkbatch.operators.walk import init_by_vertex, walk

    og = ordered_graph(t.spark, t.sf_dir, "part_supplier")
    steps = walk(og, init_by_vertex(og), 3).steps.select("wid", "step", "vid")
    return cut(steps, "step").where("step = 2").select("wid", "vid")


def _partitioned_sql() -> str:
    from walkbatch.operators.ordering import ordered_sql
    from walkbatch.operators.walk import start_sql, walk_sql

    return f"WITH RECURSIVE {walk_sql(ordered_sql('part_supplier'), start_sql('vertex'), 3)} SELECT wid, vid FROM w WHERE step = 2"


add("io_partitioned_steps", _partitioned_steps, _partitioned_sql())
