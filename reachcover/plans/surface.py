"""Queries of the operators around the methods: sources, joins, aggregates, windows, sets, scalars, vectors, streams, Python functions."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.hashing import coin48, root_index
from ..operators import coresets, rrset, weights
from ..operators import coverage as C
from ..session import settle, shared_folder
from ..sources import edgefile, graphs, tables
from ..sources.tables import table
from ..streaming import events as ev
from . import oracles as O
from . import workloads

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def add(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def both(name: str, sql: str, spark_sql: str | None = None) -> None:
    """A query given as SQL over the table names, run by Spark through its SQL surface."""
    add(name, sql)(lambda s, d: sql_over(s, d, spark_sql or sql))


def sql_over(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    for t in TABLES:
        if t in text:
            table(spark, sf_dir, t).createOrReplaceTempView(t)
    return spark.sql(text)


def folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/scan-{uuid.uuid4().hex}"


# sources and sinks
def _scan(fmt):
    def run(s, d):
        path = folder(s)
        tables.write_edges(graphs.graph(s, d, "W2"), path, fmt)
        return tables.read_edges(s, path, fmt)

    return run


for _n, _f in (("parquet", "parquet"), ("text", "text"), ("json", "json"), ("orc", "orc")):
    add(f"scan_edges_{_n}", O.W["W2"])(_scan(_f))


@add("scan_edges_source", O.W["W2"])
def _source(s, d):
    path = folder(s)
    tables.write_edges(graphs.graph(s, d, "W2"), path, "text")
    edgefile.register(s)
    return s.read.format("edge_list").option("path", path).load()


# projection and filter
add("proj_threshold", f"SELECT src, dst, indeg, p48 FROM ({O.weighted('W1')})")(lambda s, d: weights.reciprocal_indegree(graphs.graph(s, d, "W1")).select("src", "dst", "indeg", "p48"))
add("filter_selfloops", "SELECT count(*) n FROM (SELECT DISTINCT l_partkey % 100 a, l_suppkey % 100 b FROM lineitem) WHERE a <> b")(lambda s, d: table(s, d, "lineitem").select((F.col("l_partkey") % 100).alias("a"), (F.col("l_suppkey") % 100).alias("b")).distinct().where("a <> b").agg(F.count("*").alias("n")))
add("filter_in_seeds", f"SELECT src, dst FROM ({O.W['W1']}) WHERE dst IN (1378, 1001, 605) AND src NOT IN (1, 2, 3)")(lambda s, d: graphs.graph(s, d, "W1").where(F.col("dst").isin(1378, 1001, 605) & ~F.col("src").isin(1, 2, 3)))
both("filter_like_brand", "SELECT p_brand, count(*) n FROM part WHERE p_brand LIKE 'Brand#1%' AND p_size BETWEEN 5 AND 25 GROUP BY p_brand")
both("filter_between_dates", "SELECT o_orderstatus, count(*) n FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1996-01-01 00:00:00' GROUP BY o_orderstatus", "SELECT o_orderstatus, count(*) n FROM orders WHERE o_orderdate >= TIMESTAMP_NTZ '1995-01-01 00:00:00' AND o_orderdate < TIMESTAMP_NTZ '1996-01-01 00:00:00' GROUP BY o_orderstatus")
both("null_safe_nodes", "SELECT count(*) n FROM (SELECT CASE WHEN c_custkey % 7 = 0 THEN NULL ELSE c_nationkey END k FROM customer) a JOIN (SELECT CASE WHEN s_suppkey % 5 = 0 THEN NULL ELSE s_nationkey END k FROM supplier) b ON a.k IS NOT DISTINCT FROM b.k")

# joins
_hop = f"SELECT e.src, e.dst FROM ({O.W['W1']}) e WHERE e.dst % 100 = 5"


def _frontier(hint):
    def run(s, d):
        front = table(s, d, "customer").where("c_custkey % 100 = 5").select(F.col("c_custkey").alias("dst"))
        return graphs.graph(s, d, "W1").join(front.hint(hint), "dst").select("src", "dst")

    return run


for _n, _h in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("merge", "merge")):
    add(f"join_frontier_{_n}", _hop)(_frontier(_h))
_nation = f"SELECT e.src, e.dst FROM ({O.W['W1']}) e JOIN customer ON e.dst = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE n_regionkey = 1"


def _nation_frontier(hint):
    def run(s, d):
        home = table(s, d, "nation").where("n_regionkey = 1").select(F.col("n_nationkey").alias("c_nationkey"))
        front = table(s, d, "customer").join(home, "c_nationkey").select(F.col("c_custkey").alias("dst"))
        return graphs.graph(s, d, "W1").join(front.hint(hint), "dst").select("src", "dst")

    return run


for _n in ("broadcast", "shuffle_hash", "merge"):
    add(f"join_frontier_region_{_n}", _nation)(_nation_frontier(_n))
_deg = f"SELECT dst node, count(*) d FROM ({O.W['W1']}) GROUP BY dst"
add("join_left_isolated", f"SELECT c_custkey node, coalesce(d, 0) indeg FROM customer LEFT JOIN ({_deg}) ON c_custkey = node")(lambda s, d: graphs.nodes_of(s, d, "W1").join(graphs.degrees(graphs.graph(s, d, "W1")), "node", "left").select("node", F.coalesce("indeg", F.lit(0)).cast("long").alias("indeg")))
add("join_right_degree", f"SELECT c_custkey node, coalesce(d, 0) indeg FROM ({_deg}) RIGHT JOIN customer ON c_custkey = node")(lambda s, d: graphs.graph(s, d, "W1").groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("d")).join(graphs.nodes_of(s, d, "W1"), "node", "right").select("node", F.coalesce("d", F.lit(0)).alias("indeg")))
add("join_full_in_out", f"SELECT coalesce(a.node, b.node) node, a.d indeg, b.d outdeg FROM (SELECT dst node, count(*) d FROM ({O.W['W6']}) GROUP BY dst) a FULL JOIN (SELECT src node, count(*) d FROM ({O.W['W6']}) WHERE src < 12 GROUP BY src) b ON a.node = b.node")(lambda s, d: _full(s, d))


add("join_full_whole", f"SELECT coalesce(a.node, b.node) node, a.d indeg, b.d outdeg FROM (SELECT dst node, count(*) d FROM ({O.W['W1']}) GROUP BY dst) a FULL JOIN (SELECT src node, count(*) d FROM ({O.W['W1']}) GROUP BY src) b ON a.node = b.node")(lambda s, d: _full_whole(s, d))


def _full_whole(s, d):
    e = settle(graphs.graph(s, d, "W1"))
    a = e.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))
    b = e.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("outdeg"))
    return a.join(b, "node", "full")


def _full(s, d):
    e = settle(graphs.graph(s, d, "W6"))
    a = e.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))
    b = e.where("src < 12").groupBy(F.col("src").alias("node")).agg(F.count("*").alias("outdeg"))
    return a.join(b, "node", "full")


_cp = O.INCIDENCE["custpart"]
add("semi_covered", f"SELECT DISTINCT elem_id FROM ({_cp}) WHERE set_id IN (1, 2, 3, 5, 8)")(lambda s, d: table(s, d, "part").select(F.col("p_partkey").alias("elem_id")).join(graphs.incidence(s, d, "custpart").where(F.col("set_id").isin(1, 2, 3, 5, 8)), "elem_id", "left_semi"))
add("anti_uncovered", f"SELECT p_partkey elem_id FROM part WHERE p_partkey NOT IN (SELECT elem_id FROM ({_cp}) WHERE set_id IN (1, 2, 3, 5, 8))")(lambda s, d: table(s, d, "part").select(F.col("p_partkey").alias("elem_id")).join(graphs.incidence(s, d, "custpart").where(F.col("set_id").isin(1, 2, 3, 5, 8)), "elem_id", "left_anti"))
add("theta_copurchase", O.W["W3"])(graphs.copurchase_graph)
_world = f"{O.dialog_worlds()} SELECT w world, round(prob, 6) prob FROM pr WHERE model = 'ic'"
from ..operators.diffusion import world_table  # noqa: E402

add("cross_worlds_f1", _world)(lambda s, d: _worlds(s, d))


def _worlds(s, d):
    """Every world of the dialog graph; bit k is the k-th edge by tail and head."""
    edges = weights.flow_share(graphs.dialog_flows(s, d)).select("src", "dst", "p").collect()  # six at most
    return world_table(s, sorted(tuple(e) for e in edges)).withColumn("prob", F.round("prob", 6))


_c = O.coin("'lt'", "'42'", "t.w", "e.dst")
add("range_lt_pick", f"WITH e AS ({O.weighted('W2')}), t AS (SELECT range w FROM range(100)) SELECT t.w, e.dst, e.src FROM t JOIN e ON {_c} >= e.lo48 AND {_c} < e.hi48")(lambda s, d: _lt_pick(s, d))


def _lt_pick(s, d):
    w = weights.lt_intervals(weights.reciprocal_indegree(graphs.graph(s, d, "W2")))
    asks = s.range(100).toDF("w").crossJoin(F.broadcast(graphs.nodes_of(s, d, "W2"))).withColumn("c", coin48("lt", 42, F.col("w"), F.col("node")))  # 100 worlds of each node
    return asks.join(w, (asks.node == w.dst) & (asks.c >= w.lo48) & (asks.c < w.hi48)).select("w", "dst", "src")


add("interval_contacts", "SELECT a.event_id a_id, b.event_id b_id, a.user_id src, b.user_id dst FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.user_id <> b.user_id")(graphs.contacts)
add("asof_last_event", "SELECT p.event_id, (SELECT max(e.ts) FROM events e WHERE e.event_type = 'click' AND e.ts < p.ts)::VARCHAR last_click FROM events p WHERE p.event_type = 'purchase'")(lambda s, d: _asof(s, d))


def _asof(s, d):
    """Latest earlier click of each purchase, by a running maximum inside hours chained over hour totals."""
    e = table(s, d, "events").where("event_type in ('click', 'purchase')").select("event_id", "event_type", "ts", F.date_trunc("hour", "ts").alias("h"))
    click = F.when(F.col("event_type") == "click", F.col("ts"))
    before = Window.partitionBy("h").orderBy("ts", F.when(F.col("event_type") == "purchase", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = e.withColumn("own", F.max(click).over(before))
    hours = e.groupBy("h").agg(F.max(click).alias("m")).withColumn("prev", F.max("m").over(Window.orderBy("h").rowsBetween(Window.unboundedPreceding, -1)))  # one row an hour
    return rows.where("event_type = 'purchase'").join(hours, "h").select("event_id", F.date_format(F.coalesce("own", "prev"), "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("t")).select("event_id", _plain_ts("t").alias("last_click"))


def _plain_ts(c):
    """Timestamps as text without trailing zeros of the fraction."""
    return F.when(F.col(c).endswith(".000000"), F.substring(c, 1, 19)).otherwise(F.regexp_replace(c, "0+$", ""))


# aggregation
both("agg_degree_stats", "SELECT l_returnflag, count(*) n, min(l_quantity) lo, max(l_quantity) hi, round(avg(l_quantity), 6) mean, count(CASE WHEN l_discount > 0.05 THEN 1 END) many FROM lineitem GROUP BY l_returnflag")
add("agg_distinct_tokens", f"SELECT count(DISTINCT elem_id) tokens, count(DISTINCT set_id) docs FROM ({O.INCIDENCE['doctoken']})")(lambda s, d: graphs.incidence(s, d, "doctoken").agg(F.count_distinct("elem_id").alias("tokens"), F.count_distinct("set_id").alias("docs")))
both("agg_max_by", "SELECT event_type, max_by(user_id, event_id) last_user, min_by(user_id, event_id) first_user FROM events GROUP BY event_type")
both("agg_percentiles_exact", "SELECT l_linestatus, round(quantile_cont(l_quantity, 0.5), 6) med, round(quantile_cont(l_quantity, 0.9), 6) p90 FROM lineitem GROUP BY l_linestatus", "SELECT l_linestatus, round(percentile(l_quantity, 0.5), 6) med, round(percentile(l_quantity, 0.9), 6) p90 FROM lineitem GROUP BY l_linestatus")
both("agg_stddev", "SELECT c_mktsegment, round(stddev_samp(c_acctbal), 4) sd, round(var_pop(c_acctbal) / 1000, 2) var FROM customer GROUP BY c_mktsegment")
both("agg_bool", "SELECT p_brand, bool_or(p_size > 49) any_big, bool_and(p_size > 0) all_pos FROM part GROUP BY p_brand")
both("agg_bit_or_patterns", "SELECT o_orderstatus, bit_or(1 << (o_custkey % 8)::INTEGER)::BIGINT bits, bit_xor(o_orderkey % 16) x FROM orders GROUP BY o_orderstatus", "SELECT o_orderstatus, bit_or(shiftleft(1L, int(o_custkey % 8))) bits, bit_xor(o_orderkey % 16) x FROM orders GROUP BY o_orderstatus")
both("agg_corr", "SELECT round(corr(l_quantity, l_extendedprice), 6) c FROM lineitem")
add("approx_distinct_elems")(lambda s, d: graphs.incidence(s, d, "custpart").groupBy((F.col("set_id") % 10).alias("g")).agg(F.approx_count_distinct("elem_id", 0.02).alias("approx"), F.count_distinct("elem_id").alias("exact")))

# report shapes
both("cube_rr_stats", "SELECT event_type, (user_id % 4)::BIGINT shard, grouping(event_type)::INTEGER g, count(*) n FROM events GROUP BY CUBE (event_type, user_id % 4)", "SELECT event_type, user_id % 4 shard, int(grouping(event_type)) g, count(*) n FROM events GROUP BY CUBE (event_type, user_id % 4)")
both("rollup_orders_region", "SELECT r_name, n_name, count(*) n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
both("gsets_events", "SELECT event_type, user_id, count(*) n FROM events GROUP BY GROUPING SETS ((event_type), (user_id), ())")
add("pivot_event_type", "SELECT user_id, count(CASE WHEN event_type = 'click' THEN 1 END) click, count(CASE WHEN event_type = 'purchase' THEN 1 END) purchase FROM events GROUP BY user_id")(lambda s, d: table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).select("user_id", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("purchase", F.lit(0)).alias("purchase")))
add("unpivot_degrees", f"SELECT dst node, 'indeg' kind, count(*) d FROM ({O.W['W2']}) GROUP BY dst UNION ALL SELECT src, 'outdeg', count(*) FROM ({O.W['W2']}) GROUP BY src")(lambda s, d: graphs.degrees(graphs.graph(s, d, "W2")).unpivot("node", ["indeg", "outdeg"], "kind", "d").where("d > 0"))

# windows
add("win_lag_adoption", O.W["W1"])(graphs.adoption_graph)
both("win_rank_cover", "SELECT p_partkey, rank() OVER w r, dense_rank() OVER w dr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size DESC)")
both("win_ntile_degree", "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) q FROM customer")
both("win_cume_dist", "SELECT s_suppkey, round(cume_dist() OVER w, 6) cd, round(percent_rank() OVER w, 6) pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
both("win_running_gain", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) n FROM orders")
both("win_range_frame_7d", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 604800000000 PRECEDING AND CURRENT ROW) n FROM events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY unix_micros(cast(ts AS timestamp)) RANGE BETWEEN 604800000000L PRECEDING AND CURRENT ROW) n FROM events")
both("win_first_last", "SELECT event_id, first_value(event_id) OVER w f, last_value(event_id) OVER w l, nth_value(event_id, 2) OVER w s FROM events WINDOW w AS (PARTITION BY user_id, event_type ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
both("win_topk_per_type", "SELECT event_type, event_id, k FROM (SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id)::INTEGER k FROM events) WHERE k <= 3", "SELECT event_type, event_id, k FROM (SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) k FROM events) WHERE k <= 3")

# sort and limit
add("topk_global", f"SELECT set_id node, count(*) cover FROM ({_cp}) GROUP BY set_id ORDER BY cover DESC, node LIMIT 20")(lambda s, d: C.marginals(graphs.incidence(s, d, "custpart")).orderBy(F.desc("cover"), "node").limit(20))
add("topk_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) k FROM customer) WHERE k <= 2")(lambda s, d: table(s, d, "customer").withColumn("k", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("k <= 2").select("c_nationkey", "c_custkey"))
both("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
both("sort_multi_nulls", "SELECT c_custkey, k FROM (SELECT c_custkey, CASE WHEN c_custkey % 3 = 0 THEN NULL ELSE c_custkey % 10 END k FROM customer) ORDER BY k DESC NULLS LAST, c_custkey LIMIT 25")

# sets
_u = lambda t: f"SELECT user_id FROM events WHERE event_type = '{t}' AND user_id % 3 = {1 if t == 'click' else 0} OR event_type = '{t}' AND user_id % 7 = 2"
for _n, _o in (("union", "UNION ALL"), ("union_distinct", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):
    both(f"set_{_n}", f"({_u('click')}) {_o} ({_u('purchase')})")
# the same over all users: every click against the purchases of the first day, which not every user makes
_all = "SELECT user_id FROM events WHERE event_type = 'click'", "SELECT user_id FROM events WHERE event_type = 'purchase' AND ts < (SELECT min(ts) + INTERVAL 1 DAY FROM events)"
for _n, _o in (("union", "UNION ALL"), ("union_distinct", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):
    both(f"set_whole_{_n}", f"({_all[0]}) {_o} ({_all[1]})")

# scalars
add("str_tokens", f"SELECT set_id doc_id, count(*) n FROM ({O.INCIDENCE['doctoken']}) GROUP BY set_id")(lambda s, d: graphs.incidence(s, d, "doctoken").groupBy(F.col("set_id").alias("doc_id")).agg(F.count("*").alias("n")))
both("str_url_parts", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) host, upper(substr(url, 1, 5)) head, length(url)::INTEGER len FROM pages", "SELECT page_id, parse_url(url, 'HOST') host, upper(substr(url, 1, 5)) head, length(url) len FROM pages")
add("str_links", f"SELECT set_id, elem_id FROM ({O.INCIDENCE['pagelink']})")(lambda s, d: graphs.incidence(s, d, "pagelink"))
add("hash_coin48", f"SELECT c_custkey node, {O.coin(chr(39) + 'ic' + chr(39), chr(39) + '42' + chr(39), 'c_custkey', '7')} coin FROM customer")(lambda s, d: table(s, d, "customer").select(F.col("c_custkey").alias("node"), coin48("ic", 42, F.col("c_custkey"), F.lit(7)).alias("coin")))
add("hash_root60", f"SELECT c_custkey rr, {O.root('c_custkey', '1500')} idx FROM customer")(lambda s, d: table(s, d, "customer").select(F.col("c_custkey").alias("rr"), root_index(42, F.col("c_custkey"), 1500).alias("idx")))
both("date_buckets", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') mon, count(*) n FROM orders GROUP BY 1", "SELECT date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd') mon, count(*) n FROM orders GROUP BY 1")
both("date_diff_orders", "SELECT l_orderkey, l_linenumber, date_diff('day', o_orderdate::DATE, l_shipdate::DATE) AS n_days FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "SELECT l_orderkey, l_linenumber, cast(datediff(l_shipdate, o_orderdate) AS bigint) n_days FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
both("math_bounds", "SELECT c_custkey, round(ln(c_custkey + 1), 9) a, round(exp(-c_custkey / 500.0), 9) b, round(sqrt(c_custkey), 9) c, floor(c_acctbal)::BIGINT f, greatest(c_custkey, 100) g FROM customer")
_ad = f"SELECT src, list(dst ORDER BY dst) n FROM ({O.W['W2']}) GROUP BY src"
add("array_rr_ops", f"SELECT src, len(n)::INTEGER len, list_contains(n, 5) has5, len(list_intersect(n, [1, 2, 3, 4, 5]))::INTEGER common FROM ({_ad})")(lambda s, d: graphs.adjacency(graphs.graph(s, d, "W2")).select(F.col("node").alias("src"), F.size("neighbours").alias("len"), F.array_contains("neighbours", 5).alias("has5"), F.size(F.array_intersect("neighbours", F.array(*[F.lit(x).cast("long") for x in range(1, 6)]))).alias("common")))
add("array_hof", f"SELECT src, list_sum(list_transform(n, lambda x: x * 2))::BIGINT total, len(list_filter(n, lambda x: x % 2 = 0))::INTEGER even FROM ({_ad})")(lambda s, d: graphs.adjacency(graphs.graph(s, d, "W2")).select(F.col("node").alias("src"), F.aggregate(F.transform("neighbours", lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.filter("neighbours", lambda x: x % 2 == 0)).alias("even")))
add("map_decrements", f"SELECT set_id % 5 shard, count(DISTINCT set_id) n, count(*) total FROM ({_cp}) GROUP BY 1")(lambda s, d: _maps(s, d))


def _maps(s, d):
    m = C.marginals(graphs.incidence(s, d, "custpart"))
    merged = m.groupBy((F.col("node") % 5).alias("shard")).agg(F.map_from_entries(F.collect_list(F.struct("node", "cover"))).alias("m"))
    return merged.select("shard", F.size("m").cast("long").alias("n"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


both("json_props", "SELECT event_id, (props ->> '$.k')::INTEGER k FROM events", "SELECT event_id, from_json(props, 'k int').k k FROM events")
add("vec_cosine_topc", f"SELECT vec_id, near, k::INTEGER AS rank FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY cos DESC, near) k FROM ({O.NEAREST})) WHERE k <= 5")(lambda s, d: graphs.nearest(s, d).select("vec_id", "near", "rank"))
add("sample_hash", f"SELECT c_custkey FROM customer WHERE {O.coin(chr(39) + 'sub' + chr(39), chr(39) + '42' + chr(39), 'c_custkey')} < {O.ONE // 10}")(lambda s, d: table(s, d, "customer").where(coin48("sub", 42, F.col("c_custkey")) < O.ONE // 10).select("c_custkey"))
both("recursive_walk", "WITH RECURSIVE w(node, depth) AS (SELECT 0::BIGINT, 0 UNION ALL SELECT (node * 7 + 3) % 1000, depth + 1 FROM w WHERE depth < 20) SELECT node, depth FROM w", "WITH RECURSIVE w(node, depth) AS (SELECT 0L, 0 UNION ALL SELECT (node * 7 + 3) % 1000, depth + 1 FROM w WHERE depth < 20) SELECT node, depth FROM w")

# streams, read to their end
add("stream_tumbling", "SELECT epoch_us(date_trunc('day', ts)) start, event_type, count(*) n FROM events GROUP BY 1, 2")(lambda s, d: ev.run_to_end(ev.tumbling(ev.event_stream(s, d)), "complete").select(F.unix_micros("start").alias("start"), "event_type", "n"))
add("stream_sliding", "SELECT epoch_us(date_trunc('day', ts)) - k * 86400000000 start, count(*) n FROM events, range(2) r(k) GROUP BY 1")(lambda s, d: ev.run_to_end(ev.sliding(ev.event_stream(s, d)), "complete").select(F.unix_micros("start").alias("start"), "n"))
add("stream_session", "WITH a AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END fresh, event_id FROM events), b AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) k FROM a) SELECT user_id, epoch_us(min(ts)) start, count(*) n FROM b GROUP BY user_id, k")(lambda s, d: ev.run_to_end(ev.sessions(ev.event_stream(s, d)), "complete").select("user_id", F.unix_micros("start").alias("start"), "n"))
add("stream_watermark_late", "WITH m AS (SELECT max(ts) t FROM events) SELECT epoch_us(date_trunc('day', ts)) start, event_type, count(*) n FROM events, m WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= t - INTERVAL 1 DAY GROUP BY 1, 2")(lambda s, d: ev.run_to_end(ev.daily_with_watermark(ev.event_stream(s, d))).select(F.unix_micros("start").alias("start"), "event_type", "n"))
add("stream_dedupe", "SELECT DISTINCT user_id, event_type FROM events")(lambda s, d: ev.run_to_end(ev.dedupe(ev.event_stream(s, d))))
add("stream_interval_join", "SELECT a.event_id click_id, b.event_id buy_id, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")(lambda s, d: ev.run_to_end(ev.interval_join(ev.event_stream(s, d), ev.event_stream(s, d))))
add("stream_static_join", "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey")(lambda s, d: ev.run_to_end(ev.static_join(ev.event_stream(s, d).select("event_id", "user_id"), table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_nationkey"))).select("event_id", "c_nationkey"))
add("stream_adoption_state", O.W["W2"])(lambda s, d: ev.run_to_end(ev.adoption_edges(ev.event_stream(s, d))).distinct())


@add("stream_marginals", "SELECT user_id node, count(*) cover FROM events GROUP BY user_id")
def _stream_marginals(s, d):
    kept: list[DataFrame] = []
    stream = ev.event_stream(s, d).select(F.col("user_id").alias("set_id"), F.col("event_id").alias("elem_id"))
    ev.stream_marginals(stream, lambda df: kept.append(df)).awaitTermination()
    return kept[-1]


# Python surface
_pop = "SELECT c_custkey, bit_count(c_custkey)::INTEGER bits FROM customer"
add("udf_scalar", _pop)(lambda s, d: table(s, d, "customer").select("c_custkey", udfs.popcount("c_custkey").alias("bits")))
add("udf_arrow", f"WITH a AS ({_ad}) SELECT x.src, y.src other, round(len(list_intersect(x.n, y.n)) / len(list_distinct(list_concat(x.n, y.n))), 9) jac FROM a x JOIN a y ON y.src = x.src + 1")(lambda s, d: _jaccards(s, d))


def _jaccards(s, d):
    a = settle(graphs.adjacency(graphs.graph(s, d, "W2")))
    b = a.select(F.col("node").alias("other"), F.col("neighbours").alias("m"), (F.col("node") - 1).alias("key"))
    return a.join(b, a.node == b.key).select(F.col("node").alias("src"), "other", F.round(udfs.jaccard("neighbours", "m"), 9).alias("jac"))


add("udaf_cover", f"SELECT set_id % 10 g, count(DISTINCT elem_id) n FROM ({_cp}) GROUP BY 1")(lambda s, d: graphs.incidence(s, d, "custpart").groupBy((F.col("set_id") % 10).alias("g")).agg(udfs.covered_count("elem_id").alias("n")))


@add("udtf_walk", f"WITH RECURSIVE {O.samples('W2', 'lt', 20)} SELECT rr, node FROM r")
def _walks(s, d):
    udfs.register(s)
    tails = s.createDataFrame([({r.node: r.neighbours for r in graphs.adjacency(graphs.graph(s, d, "W2"), "in").collect()},)], "m map<bigint,array<bigint>>")
    tails.createOrReplaceTempView("g_tails")
    rrset.root_rows(graphs.nodes_of(s, d, "W2"), 0, 20).createOrReplaceTempView("g_roots")
    return s.sql("SELECT rr, node FROM g_roots, g_tails, LATERAL rr_walk(int(root), m, 42, int(rr))").select("rr", F.col("node").cast("long").alias("node"))


@add("udtf_greedy", "SELECT step::INTEGER step, node::BIGINT node, gain::BIGINT gain FROM (VALUES (1, 1, 3), (2, 2, 3)) t(step, node, gain)")
def _table_greedy(s, d):
    udfs.register(s)
    workloads.example_rr(s).select(F.explode("nodes").alias("set_id"), F.col("rr").alias("elem_id")).createOrReplaceTempView("g_member")
    return s.sql("SELECT step, node, gain FROM greedy_cover(TABLE(SELECT set_id, elem_id FROM g_member) WITH SINGLE PARTITION, 2)")


add("apply_in_pandas_greedy", f"WITH {O.part_picks(_cp, 'set_id % 4', 3)} SELECT part::INTEGER part, node, gain, step::INTEGER step FROM pall")(lambda s, d: coresets.local_picks(coresets.partition_sets(graphs.incidence(s, d, "custpart"), 4), 3))
add("cogroup_compare", "SELECT coalesce(a.k, b.k) k, coalesce(a.n, 0) n_a, coalesce(b.n, 0) n_b FROM (SELECT user_id k, count(*) n FROM events WHERE event_type = 'click' GROUP BY 1) a FULL JOIN (SELECT user_id k, count(*) n FROM events WHERE event_type = 'purchase' GROUP BY 1) b ON a.k = b.k")(lambda s, d: udfs.compare(table(s, d, "events").where("event_type = 'click'"), table(s, d, "events").where("event_type = 'purchase'"), "user_id"))
add("map_in_arrow_rr", f"WITH RECURSIVE {O.samples('W2', 'ic', 300)} SELECT rr, count(*) n FROM r GROUP BY rr")(lambda s, d: rrset.sample(*workloads.weighted_graph(s, d, "W2"), 0, 300).select("rr", F.size("nodes").cast("long").alias("n")))


@add("sql_views", f"WITH RECURSIVE {O.samples('W2', 'ic', 300)} SELECT node, count(*) cover FROM r GROUP BY node ORDER BY cover DESC, node LIMIT 5")
def _views(s, d):
    rr = settle(rrset.sample(*workloads.weighted_graph(s, d, "W2"), 0, 300))
    udfs.views(s, rr=rr, marginal=C.marginals(rrset.members(rr)))
    return s.sql("SELECT node, cover FROM g_marginal ORDER BY cover DESC, node LIMIT :k", args={"k": 5})
