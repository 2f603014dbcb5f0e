"""Queries of the methods, variants, baselines and measures, each with its SQL where SQL can express it."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import ImParams
from ..functions import bounds as B
from ..operators import coresets, diffusion, metrics, rrset, weights
from ..operators import coverage as C
from ..session import settle
from ..sources import graphs
from ..sources.tables import table as _table
from . import maximize, workloads
from . import oracles as O

THETA = 1500
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return put


def _weighted(s, d, g, model="ic"):
    return workloads.weighted_graph(s, d, g, model)


def _rr(s, d, g, model="ic", theta=THETA, **o):
    w, nodes = _weighted(s, d, g, model)
    return rrset.sample(w, nodes, 0, theta, model, **o)


def _population(s, d, g):
    return graphs.nodes_of(s, d, g).count()


def _smallest(s, d, g, count: int = 3) -> list[int]:
    return [r.node for r in graphs.nodes_of(s, d, g).orderBy("node").limit(count).collect()]


def _member(s, d, name):
    return settle(graphs.incidence(s, d, name))


# graphs and weights
for _g in ("W1", "W2", "W3", "W4", "W5", "W6", "W7", "W8"):
    add(f"graph_{_g.lower()}", O.W[_g])(lambda s, d, g=_g: graphs.graph(s, d, g))
_STATS = " UNION ALL ".join(f"SELECT '{g}' graph, 'directed' kind, (SELECT count(*) FROM ({O.NODES[g]})) n, count(*) m, (SELECT max(c) FROM (SELECT count(*) c FROM ({O.W[g]}) GROUP BY dst)) max_indeg, round(2 * count(*) / (SELECT count(*) FROM ({O.NODES[g]})), 4) mean_degree FROM ({O.W[g]})" for g in ("W1", "W2", "W3", "W6"))
add("x_datasets", _STATS)(workloads.datasets)
add("graph_degrees", f"SELECT node, sum(i)::BIGINT indeg, sum(o)::BIGINT outdeg FROM (SELECT dst node, 1 i, 0 o FROM ({O.W['W2']}) UNION ALL SELECT src, 0, 1 FROM ({O.W['W2']})) GROUP BY node")(lambda s, d: graphs.degrees(graphs.graph(s, d, "W2")))
add("graph_adjacency", f"SELECT src node, count(*) n, min(dst) a, max(dst) b FROM ({O.W['W2']}) GROUP BY src")(lambda s, d: graphs.adjacency(graphs.graph(s, d, "W2")).select("node", F.size("neighbours").cast("long").alias("n"), F.element_at("neighbours", 1).alias("a"), F.element_at("neighbours", -1).alias("b")))
add("graph_densify", "SELECT node, row_number() OVER (ORDER BY node) - 1 idx FROM (SELECT DISTINCT c_name node FROM customer)")(lambda s, d: _dense(s, d))
add("weights_wc", f"SELECT src, dst, indeg, p48 FROM ({O.weighted('W2')})")(lambda s, d: weights.reciprocal_indegree(graphs.graph(s, d, "W2")).select("src", "dst", "indeg", "p48"))
add("weights_lt", f"SELECT src, dst, rank, lo48, hi48 FROM ({O.weighted('W2')})")(lambda s, d: weights.lt_intervals(weights.reciprocal_indegree(graphs.graph(s, d, "W2"))).select("src", "dst", "rank", "lo48", "hi48"))
add("weights_flow", f"SELECT src, dst, ({O.ONE} // sum(flow) OVER (PARTITION BY dst) * flow)::BIGINT p48 FROM ({O.FLOW})")(lambda s, d: weights.flow_share(graphs.trade_flows(s, d)).select("src", "dst", "p48"))
add("weights_dialog", f"SELECT src, dst, ({O.ONE} // sum(flow) OVER (PARTITION BY dst) * flow)::BIGINT p48 FROM ({O.DIALOG})")(lambda s, d: weights.flow_share(graphs.dialog_flows(s, d)).select("src", "dst", "p48"))
_tri = O.coin("'tri'", "'42'", "src", "dst")
add("weights_trivalency", f"SELECT src, dst, CASE {_tri} % 3 WHEN 0 THEN 0.1 WHEN 1 THEN 0.01 ELSE 0.001 END::DOUBLE p FROM ({O.W['W2']})")(lambda s, d: weights.trivalency(graphs.graph(s, d, "W2")).select("src", "dst", "p"))
add("weights_constant", f"SELECT src, dst, floor(0.1::DOUBLE * {O.ONE})::BIGINT p48 FROM ({O.W['W2']})")(lambda s, d: weights.constant(graphs.graph(s, d, "W2"), 0.1).select("src", "dst", "p48"))


def _dense(s, d):
    from ..sources.tables import densify, table

    return densify(s.createDataFrame([], "src string, dst string"), table(s, d, "customer").select("c_name"))[0]


# reverse sampling
_rows = lambda g, m, t=THETA: f"WITH RECURSIVE {O.samples(g, m, t)} SELECT rr, node FROM r"
for _g, _m in (("W1", "ic"), ("W2", "ic"), ("W3", "ic"), ("W1", "lt"), ("W2", "lt"), ("W3", "lt")):
    add(f"rr_{_m}_{_g.lower()}", _rows(_g, _m))(lambda s, d, g=_g, m=_m: rrset.to_rows(_rr(s, d, g, m)))
    add(f"rr_stats_{_m}_{_g.lower()}", f"WITH RECURSIVE {O.samples(_g, _m, THETA)}, z AS (SELECT rr, count(*) c FROM r GROUP BY rr) SELECT count(*) rr_sets, sum(c)::BIGINT total_size, round(avg(c), 6) mean_size, max(c)::INTEGER max_size FROM z")(lambda s, d, g=_g, m=_m: metrics.rr_stats(_rr(s, d, g, m)))
add("rr_relational_ic_w2", _rows("W2", "ic", 100))(lambda s, d: rrset.to_rows(_rr(s, d, "W2", "ic", 100, plan="relational")))
add("rr_relational_lt_w2", _rows("W2", "lt", 60))(lambda s, d: rrset.to_rows(_rr(s, d, "W2", "lt", 60, plan="relational")))
add("rr_roots", f"WITH RECURSIVE {O.samples('W1', 'ic', THETA)} SELECT rr, node root FROM roots")(lambda s, d: rrset.root_rows(graphs.nodes_of(s, d, "W1"), 0, THETA))
_wid = f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)}, i AS (SELECT dst node, count(*) d FROM e GROUP BY dst), z AS (SELECT rr, count(*) size, sum(coalesce(d, 0))::BIGINT width FROM r LEFT JOIN i USING (node) GROUP BY rr)"
add("rr_width", f"{_wid} SELECT rr, size, width FROM z")(lambda s, d: rrset.widths(_rr(s, d, "W2"), graphs.graph(s, d, "W2")))
add("rr_ept", f"{_wid} SELECT round(avg(width), 6) ept, sum(width)::BIGINT total_width FROM z")(lambda s, d: metrics.ept(_rr(s, d, "W2")))
add("rr_eps", f"{_wid} SELECT round(avg(size), 6) eps, round(sum(size) / {THETA}, 6) eps_from_singles FROM z")(lambda s, d: metrics.eps(_rr(s, d, "W2"), _population(s, d, "W2")))
add("rr_balance", f"{_wid} SELECT rr % 4 shard, count(*) sets, sum(size)::BIGINT total_size, sum(width)::BIGINT total_width, round(sum(size) / avg(sum(size)) OVER (), 6) size_over_mean FROM z GROUP BY rr % 4")(lambda s, d: metrics.balance(_rr(s, d, "W2"), 4))
add("rr_extend", _rows("W2", "ic", 900))(lambda s, d: _extended(s, d))
add("rr_arrays_rows", f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)} SELECT rr, count(*)::INTEGER n, min(node) a, max(node) b FROM r GROUP BY rr")(lambda s, d: rrset.to_arrays(rrset.to_rows(_rr(s, d, "W2"))).select("rr", F.size("nodes").alias("n"), F.element_at("nodes", 1).alias("a"), F.element_at("nodes", -1).alias("b")))
add("rr_subset_w2")(lambda s, d: metrics.rr_stats(_rr(s, d, "W2", generator="subset")))
add("rr_xx64_w1")(lambda s, d: metrics.rr_stats(_rr(s, d, "W1", coin="xx64")))
add("estimate_spread_rr", f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)} SELECT {THETA}::BIGINT theta, count(DISTINCT rr) covered, round((SELECT count(*) FROM v) * count(DISTINCT rr) / {THETA}, 6) spread FROM r WHERE node IN (SELECT node FROM v ORDER BY node LIMIT 3)")(lambda s, d: rrset.estimate_spread(_rr(s, d, "W2"), _smallest(s, d, "W2"), _population(s, d, "W2")).select("theta", "covered", F.round("spread", 6).alias("spread")))
_line = "SELECT c_custkey node, greatest(0, floor(c_acctbal))::BIGINT w FROM customer"
_idx = O.root("range", "(SELECT sum(w)::BIGINT FROM x)")
add("rr_weighted_roots", f"WITH x AS ({_line}), y AS (SELECT node, (sum(w) OVER (ORDER BY node))::BIGINT hi, (sum(w) OVER (ORDER BY node) - w)::BIGINT lo FROM x WHERE w > 0), t AS (SELECT range rr, {_idx} u FROM range(500)) SELECT rr, node root FROM t JOIN y ON u >= lo AND u < hi")(lambda s, d: rrset.root_rows(graphs.nodes_of(s, d, "W1"), 0, 500, weights=_balances(s, d)))


def _balances(s, d):
    from ..sources.tables import table

    return table(s, d, "customer").select(F.col("c_custkey").alias("node"), F.greatest(F.floor("c_acctbal"), F.lit(0)).cast("long").alias("weight"))


def _extended(s, d):
    w, nodes = _weighted(s, d, "W2")
    store = rrset.RRStore(s, w, nodes, coin="md5")
    for want in (200, 500, 900):
        store.extend(want)
    return rrset.to_rows(store.all())


# maximum coverage
def _cover(name, run, sql=None):
    add(name, sql)(lambda s, d: run(s, d).frame(s))


_r1 = O.rr_greedy("W1", "ic", THETA, 10)
_cover("cover_step_k10", lambda s, d: C.ed_greedy(settle(_rr(s, d, "W1")), 10, "step"), _r1)
_cover("cover_block_k10", lambda s, d: C.ed_greedy(settle(_rr(s, d, "W1")), 10), _r1)
_cover("cover_rows_k10", lambda s, d: C.ed_greedy(settle(rrset.members(_rr(s, d, "W1"))), 10), _r1)
_cover("cover_table_k10", lambda s, d: C.ed_greedy(settle(rrset.members(_rr(s, d, "W1"))), 10, driver_nodes=0), _r1)
_cover("cover_seq_k10", lambda s, d: C.seq_greedy(_rr(s, d, "W1"), 10), _r1)
_cover("cover_gather_k10", lambda s, d: C.gather_greedy(_rr(s, d, "W1"), 10)[0], _r1)
_cover("cover_lt_k10", lambda s, d: C.ed_greedy(settle(_rr(s, d, "W1", "lt")), 10), O.rr_greedy("W1", "lt", THETA, 10))
for _n, _k in (("near_W1", 20), ("near_W3", 20), ("near_W2", 4), ("custpart", 10), ("suppcust", 10), ("doctoken", 10), ("pagelink", 10), ("userkind", 10)):
    _cover(f"cover_{_n.lower()}", lambda s, d, n=_n, k=_k: C.ed_greedy(_member(s, d, n), k), O.cover_greedy(_n, _k))
add("cover_marginals", f"WITH RECURSIVE {O.samples('W1', 'ic', THETA)} SELECT node, count(*) cover FROM r GROUP BY node")(lambda s, d: C.marginals(rrset.members(_rr(s, d, "W1"))))
add("cover_merge_marginals", f"WITH RECURSIVE {O.samples('W2', 'ic', 900)} SELECT node, count(*) cover FROM r GROUP BY node")(lambda s, d: C.merge_marginals(C.marginals(rrset.members(_rr(s, d, "W2", theta=400))), C.marginals(rrset.members(_extended(s, d).where("rr >= 400").groupBy("rr").agg(F.collect_set("node").alias("nodes"))))))
add("cover_count", f"SELECT count(DISTINCT elem_id) covered FROM ({O.INCIDENCE['custpart']}) WHERE set_id IN (1, 2, 3, 5, 8)")(lambda s, d: s.createDataFrame([(C.coverage(graphs.incidence(s, d, "custpart"), [1, 2, 3, 5, 8]),)], "covered long"))
_dec = O.INCIDENCE["custpart"]
add("cover_decrements", f"WITH m AS ({_dec}) SELECT set_id node, count(*) AS \"drop\" FROM m WHERE elem_id IN (SELECT elem_id FROM m WHERE set_id = 5) AND elem_id NOT IN (SELECT elem_id FROM m WHERE set_id IN (1, 2)) GROUP BY set_id")(lambda s, d: C.decrements(_member(s, d, "custpart"), [1, 2], [5], 4).groupBy("node").agg(F.sum("drop").alias("drop")))
add("cover_postings", f"SELECT set_id, count(*) n FROM ({_dec}) GROUP BY set_id")(lambda s, d: C.build_postings(graphs.incidence(s, d, "custpart"), 4).groupBy("set_id").agg(F.count("*").alias("n")))
_wmem = f"SELECT set_id, elem_id, round(p_retailprice)::BIGINT w FROM ({_dec}) JOIN part ON elem_id = p_partkey"
_cover("cover_weighted", lambda s, d: C.ed_greedy(_member(s, d, "custpart"), 8, weights=_prices(s, d)), f"WITH {O.greedy(_wmem, 8, weight='sum(w)')} SELECT * FROM gall")
_cover("cover_target", lambda s, d: C.ed_greedy(_member(s, d, "userkind"), 100, target=300), f"WITH {O.greedy(O.INCIDENCE['userkind'], 40)} SELECT * FROM gall WHERE covered - gain < 300 AND gain > 0")
_cover("cover_min_gain", lambda s, d: C.ed_greedy(_member(s, d, "suppcust"), 100, min_gain=60), f"WITH {O.greedy(O.INCIDENCE['suppcust'], 12)} SELECT * FROM gall WHERE gain >= 60")
_COST = "(1 + node % 3)"
_cover("cover_budgeted", lambda s, d: C.budgeted_greedy(_member(s, d, "userkind"), _costs(s, d), 12.0), f"WITH {O.budgeted(O.INCIDENCE['userkind'], _COST, 12)} SELECT * FROM ball")


def _prices(s, d):
    from ..sources.tables import table

    return table(s, d, "part").select(F.col("p_partkey").alias("elem_id"), F.round("p_retailprice").cast("long").alias("weight"))


def _costs(s, d):
    return graphs.nodes_of(s, d, "W2").select("node", (1 + F.col("node") % 3).cast("double").alias("cost"))


# set-distributed schemes
_mod = lambda l: f"set_id % {l}"
_rand = f"{O.coin(chr(39) + 'part' + chr(39), chr(39) + '42' + chr(39), 'set_id')} % 4"
for _l in (4, 16):
    _cover(f"coreset_two_round_l{_l}", lambda s, d, l=_l: coresets.two_round(_member(s, d, "custpart"), 8, l), O.two_round("custpart", _mod(_l), 8))
_cover("coreset_random_l4", lambda s, d: coresets.two_round(_member(s, d, "custpart"), 8, 4, how="random"), O.two_round("custpart", _rand, 8))
_cover("coreset_random_best", lambda s, d: coresets.random_two_round(_member(s, d, "custpart"), 8, 4), O.best_of("custpart", _rand, 8, 8))
_cover("coreset_large", lambda s, d: coresets.large_coreset(_member(s, d, "custpart"), 8, 4), O.best_of("custpart", _rand, 8, 32))
_cover("coreset_threshold", lambda s, d: coresets.threshold_scaling(_member(s, d, "custpart"), 8, 0.2))
_cover("coreset_pool", lambda s, d: coresets.multi_round_pool(_member(s, d, "custpart"), 8, 4))
add("coreset_partition", f"SELECT set_id % 4 part, count(*) AS \"rows\" FROM ({_dec}) GROUP BY 1")(lambda s, d: coresets.partition_sets(graphs.incidence(s, d, "custpart"), 4).groupBy(F.col("part").cast("long").alias("part")).agg(F.count("*").alias("rows")))
_two = O.two_round("custpart", _mod(4), 8).removesuffix(" SELECT * FROM gall")
add("coverage_ratio", f"{_two}, {O.greedy('SELECT set_id, elem_id FROM pm', 8, 'h')} SELECT round((SELECT max(covered) FROM gall) / (SELECT max(covered) FROM hall), 6) ratio")(lambda s, d: _ratio(s, d))


def _ratio(s, d):
    m = _member(s, d, "custpart")
    return s.createDataFrame([(round(metrics.coverage_ratio(m, C.ed_greedy(m, 8), coresets.two_round(m, 8, 4)), 6),)], "ratio double")


# maximisers; the SQL works out its own sample sizes
_MD5 = dict(coin="md5", epsilon=0.5)
_im = lambda s, d, g, p: maximize.maximize_influence(*_weighted(s, d, g, p.model), p)


def _whole(graph: str, model: str, k: int) -> str:
    return f"WITH RECURSIVE {O.two_phase(graph, model, k, 0.5)} SELECT * FROM gall WHERE gain > 0"


for _g, _m, _k in (("W2", "ic", 5), ("W2", "lt", 5), ("W1", "ic", 10), ("W1", "lt", 10)):
    _cover(f"im_{_m}_{_g.lower()}", lambda s, d, g=_g, m=_m, k=_k: _im(s, d, g, ImParams(k=k, model=m, **_MD5)).seeds, _whole(_g, _m, _k))
_cover("im_sequential_w2", lambda s, d: maximize.sequential(*_weighted(s, d, "W2"), ImParams(k=5, **_MD5)).seeds, _whole("W2", "ic", 5))
_trace_sql = f"""
WITH RECURSIVE {O.two_phase("W2", "ic", 5, 0.5)}
SELECT t::INTEGER round, theta, covered, ok accepted FROM search, stop WHERE t <= last
UNION ALL SELECT (SELECT count(*) FROM search, stop WHERE t <= last)::INTEGER + 1, (SELECT theta FROM fin), max(covered), true FROM gall
"""
add("im_trace_w2", _trace_sql)(lambda s, d: _im(s, d, "W2", ImParams(k=5, **_MD5)).trace_frame(s).select("round", "theta", "covered", "accepted"))
_cover("im_subset_w2", lambda s, d: _im(s, d, "W2", ImParams(k=5, epsilon=0.5, generator="subset")).seeds)
_cover("im_holdout_w2", lambda s, d: maximize.holdout(*_weighted(s, d, "W2"), ImParams(k=5, epsilon=0.5)).seeds)
_cover("im_paired_bounds_w2", lambda s, d: maximize.paired_bounds(*_weighted(s, d, "W2"), ImParams(k=5, epsilon=0.5)).seeds)
_cover("im_trade_w6", lambda s, d: _im(s, d, "W6", ImParams(k=3, epsilon=0.5, model="lt")).seeds)
_drawn = _idx.replace("range", "rr")
_targeted = f"x AS ({_line}), y AS (SELECT node, (sum(w) OVER (ORDER BY node))::BIGINT hi, (sum(w) OVER (ORDER BY node) - w)::BIGINT lo FROM x WHERE w > 0), u AS (SELECT rr, {_drawn} u FROM (SELECT unnest(range(2000))::BIGINT rr)), r AS (SELECT rr, node FROM u JOIN y ON u >= lo AND u < hi UNION SELECT r.rr, e.src FROM r JOIN e ON e.dst = r.node WHERE {O.live_edge('ic', 42)})"
_cover("im_targeted_w1", lambda s, d: maximize.targeted(*_weighted(s, d, "W1"), _balances(s, d), 2000, ImParams(k=5, coin="md5"))[0], f"WITH RECURSIVE {O.graph_ctes('W1')}, {_targeted}, {O.greedy('SELECT node set_id, rr elem_id FROM r', 5)} SELECT * FROM gall")
_cover("im_budgeted_w2", lambda s, d: maximize.budgeted(settle(_rr(s, d, "W2")), _costs(s, d), 8.0), f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)}, {O.budgeted('SELECT node set_id, rr elem_id FROM r', _COST, 8)} SELECT * FROM ball")
_cover("im_minimize_seeds_w2", lambda s, d: maximize.minimize_seeds(settle(_rr(s, d, "W2")), _population(s, d, "W2"), 40.0), f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)}, {O.greedy('SELECT node set_id, rr elem_id FROM r', 10)} SELECT * FROM gall WHERE covered - gain < ceil(40 * {THETA} / (SELECT count(*) FROM v)) AND gain > 0")
_cover("im_profit_w2", lambda s, d: maximize.profit(settle(_rr(s, d, "W2")), _population(s, d, "W2"), 4.0), f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)}, {O.greedy('SELECT node set_id, rr elem_id FROM r', 10)} SELECT * FROM gall WHERE gain >= greatest(1, ceil(4 * {THETA} / (SELECT count(*) FROM v)))")
add("heur_degree", f"SELECT src node, count(*) outdeg FROM ({O.W['W1']}) GROUP BY src ORDER BY outdeg DESC, node LIMIT 10")(lambda s, d: maximize.degree_heuristic(graphs.graph(s, d, "W1"), 10))
_e2 = f"SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY dst) p FROM ({O.W['W2']})"
add("heur_path", f"WITH e AS (SELECT src a, dst b, p::DOUBLE p FROM ({_e2})), q AS (SELECT a u, b v, p FROM e UNION ALL SELECT x.a, y.b, x.p * y.p FROM e x JOIN e y ON x.b = y.a WHERE x.a <> y.b AND x.p * y.p >= 0.001), z AS (SELECT u, v, 1 - exp(sum(ln(1 - least(p, 1 - 1e-12)))) i FROM q GROUP BY u, v) SELECT u node, round(sum(i), 6) influence FROM z GROUP BY u ORDER BY influence DESC, node LIMIT 5")(lambda s, d: maximize.path_heuristic(weights.reciprocal_indegree(graphs.graph(s, d, "W2")), 5))
add("heur_community")(lambda s, d: maximize.community_degree(graphs.graph(s, d, "W2"), graphs.nodes_of(s, d, "W2"), 5))
add("heur_monte_carlo")(lambda s, d: s.createDataFrame(maximize.monte_carlo_greedy(*_weighted(s, d, "W7"), 1, 40), "node long, spread double"))

# forward simulation and exact values
_fic = O.coin("'fic'", "'42'", "t.trial", "e.src", "e.dst")
_fwd = f"WITH RECURSIVE {O.graph_ctes('W2')}, t AS (SELECT range trial, node FROM range(20), (SELECT node FROM v ORDER BY node LIMIT 3) UNION SELECT t.trial, e.dst FROM t JOIN e ON e.src = t.node WHERE {_fic} < e.p48)"
_trace = lambda s, d, m="ic": diffusion.simulate(_weighted(s, d, "W2", m)[0], s.createDataFrame([(x,) for x in _smallest(s, d, "W2")], "node long"), 20, m)
add("forward_ic", f"{_fwd} SELECT trial, node FROM t")(lambda s, d: _trace(s, d).select("trial", "node"))
add("forward_spread", f"{_fwd} SELECT count(DISTINCT trial) trials, round(count(*) / count(DISTINCT trial), 6) spread FROM t")(lambda s, d: diffusion.estimate_spread_distributed(_trace(s, d), 4).select("trials", F.round("spread", 6).alias("spread")))
_MODELS = ("ic", "lt")
add("exact_spread_f1", f"{O.dialog_worlds()} SELECT model, node::INTEGER node, round(sum(prob * c), 6) spread FROM pr JOIN (SELECT w, node0 node, count(*) c FROM r GROUP BY w, node0) USING (w) GROUP BY model, node")(lambda s, d: _exact_spread(s, d))
add("exact_rr_f1", f"{O.dialog_worlds()} SELECT model, nodes, round(sum(prob), 6) prob FROM pr JOIN (SELECT w, string_agg(node0::VARCHAR, ',' ORDER BY node0) nodes FROM r WHERE node = 1 GROUP BY w) USING (w) GROUP BY model, nodes HAVING round(sum(prob), 12) > 0")(lambda s, d: _exact_rr(s, d))


def _exact_spread(s, d):
    g = _weighted(s, d, "W7")[0]
    return s.createDataFrame([(m, v, round(diffusion.exact_spread(g, [v], m), 6)) for m in _MODELS for v in range(len(graphs.ROLES))], "model string, node int, spread double")


def _exact_rr(s, d):
    """The distribution of the RR set of the role "user"."""
    g = _weighted(s, d, "W7")[0]
    rows = [diffusion.exact_rr(g, 1, m).select(F.lit(m).alias("model"), F.array_join(F.col("nodes").cast("array<string>"), ",").alias("nodes"), F.round("prob", 6).alias("prob")) for m in _MODELS]
    return rows[0].unionByName(rows[1])


_cover("cover_f2", lambda s, d: C.ed_greedy(settle(C.as_arrays(graphs.incidence(s, d, "suppcust"))), 2), O.cover_greedy("suppcust", 2))
_cover("cover_f8", lambda s, d: C.ed_greedy(_member(s, d, "custpart"), 4), O.cover_greedy("custpart", 4))
_cover("coreset_f8", lambda s, d: coresets.two_round(_member(s, d, "custpart"), 4, 4), O.two_round("custpart", "set_id % 4", 4))

# bounds
_lnc = lambda n, k: f"(SELECT sum(ln(({n} - i)::DOUBLE) - ln((i + 1)::DOUBLE)) FROM range({k}) t(i))"
_EPS, _N, _K, _D = 0.5, "n", 10, 5e-10


def _bounds_sql() -> str:
    c, d = _lnc(_N, _K), f"ln(2 / {_D}::DOUBLE)"
    e = f"(sqrt(2) * {_EPS})"
    lp = f"(2 + 2 * {e} / 3) * ({c} + {d} + ln(log2({_N}::DOUBLE))) * {_N} / ({e} * {e})"
    a, b = f"sqrt({d} + ln(2))", f"sqrt((1 - exp(-1)) * ({c} + {d} + ln(2)))"
    ls = f"2 * {_N} * pow((1 - exp(-1)) * {a} + {b}, 2) / ({_EPS} * {_EPS})"
    return f"WITH p AS (SELECT count(DISTINCT c_custkey) n FROM customer) SELECT round({lp}, 3) lambda_prime, round({a}, 9) alpha, round({b}, 9) beta, round({ls}, 3) lambda_star FROM p"


def _bounds(s, d):
    n = _population(s, d, "W1")
    return s.createDataFrame([(round(B.lambda_prime(n, _K, _EPS, _D), 3), *[round(x, 9) for x in B.alpha_beta(n, _K, _D)], round(B.lambda_star(n, _K, _EPS, _D), 3))], "lambda_prime double, alpha double, beta double, lambda_star double")


def _deltas(s, d):
    """For the users of the events and for the customers."""
    sizes = ((_population(s, d, "W2"), 5), (_population(s, d, "W1"), 10))
    rows = [(n, k, B.delta_prime(n, k, 0.5, 1 / n)) for n, k in sizes]
    return s.createDataFrame([(n, k, x, math.ceil(B.lambda_star(n, k, 0.5, x))) for n, k, x in rows], "n int, k int, delta_prime double, theta_max long")


def _parts_bought(s, d) -> int:
    return _table(s, d, "lineitem").agg(F.count_distinct("l_partkey")).first()[0]


add("bounds_table", _bounds_sql())(_bounds)
add("bounds_delta_prime")(_deltas)
add("coreset_guarantees", "SELECT scheme, rounds::BIGINT rounds, round(share, 9) share FROM (VALUES ('threshold_scaling', ceil(ln((SELECT count(DISTINCT l_partkey) FROM lineitem)::DOUBLE) / 0.1), 1 - exp(-1) - 0.1), ('two_round', 1, (1 - exp(-1)) * (1 - exp(-1)) / 16), ('large_coreset', 1, 0.545 - 1.0 / 50), ('random_partition', 1, (1 - exp(-1)) / 2), ('multi_round_pool', 10, 1 - exp(-1) - 0.1), ('element_distributed', 50, 1 - exp(-1))) t(scheme, rounds, share)")(lambda s, d: s.createDataFrame([(a, int(r), round(x, 9)) for a, r, x in B.coreset_guarantees(16, 50, 50, 0.1, _parts_bought(s, d))], "scheme string, rounds long, share double"))

# experiments
add("x_worked_examples")(workloads.worked_examples)
_sizes = lambda g: f"SELECT '{g}' graph, 1500::BIGINT rr_sets, sum(c)::BIGINT total_size FROM (WITH RECURSIVE {O.samples(g, 'ic', THETA)} SELECT rr, count(*) c FROM r GROUP BY rr)"
add("x_rr_sizes", " UNION ALL ".join(_sizes(g) for g in ("W1", "W2", "W3")))(lambda s, d: workloads.rr_sizes(s, d).select("graph", "rr_sets", "total_size"))
add("x_im_ic_scaling")(lambda s, d: workloads.im_ic_scaling(s, d))
add("x_im_ic_cores")(lambda s, d: workloads.im_ic_cores(s, d))
add("x_im_subset_cores")(lambda s, d: workloads.im_subset_cores(s, d))
add("x_im_lt_scaling")(lambda s, d: workloads.im_lt_scaling(s, d))
add("x_cover_scaling")(lambda s, d: workloads.cover_scaling(s, d).select("graph", "shards", "k", "algorithm", "seconds_total", "rounds", "tuples", "coverage"))
add("x_cover_ratio")(lambda s, d: workloads.cover_ratio(s, d).select("graph", "shards", "k", "epsilon", "coverage", "ratio"))
add("x_defaults_sweep")(lambda s, d: workloads.defaults_sweep(s, d))
add("x_speedup", "SELECT cores, round(8.0 / seconds, 4) speedup, round(8.0 / seconds / cores, 4) efficiency FROM (VALUES (1, 8.0), (2, 4.4), (4, 2.5)) t(cores, seconds)")(lambda s, d: metrics.speedup(s.createDataFrame([("r", 1, 8.0), ("r", 2, 4.4), ("r", 4, 2.5)], "run string, cores int, seconds double")).select("cores", "speedup", "efficiency"))
add("x_comm")(lambda s, d: s.createDataFrame(metrics.comm(C.ed_greedy(settle(_rr(s, d, "W2")), 5), _population(s, d, "W2"), 4)))
