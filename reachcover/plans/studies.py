"""Queries of measures, experiments and extensions: slots of cascades, checks of the theory, communication, layouts, sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..config import ImParams
from ..functions import bounds as B
from ..operators import coverage as C
from ..operators import diffusion, metrics, rrset, weights
from ..session import settle, shared_folder
from ..sources import graphs, tables
from . import maximize, workloads
from . import oracles as O
from .methods import QUERIES, SQL, THETA, _cover, _member, _rr, _smallest, _weighted, _wid, add

# forward simulation with its time slots
_TRIALS = 20
_LIVE = f"SELECT trial, e.src, e.dst FROM e, (SELECT range trial FROM range({_TRIALS})) w WHERE {O.coin(chr(39) + 'fic' + chr(39), chr(39) + '42' + chr(39), 'trial', 'e.src', 'e.dst')} < e.p48"
#: Walks of every length up to the number of nodes; the first slot of a node is its shortest one.
_SLOTS = f"WITH RECURSIVE {O.graph_ctes('W2')}, live AS MATERIALIZED ({_LIVE}), t AS (SELECT range trial, node, 0 slot FROM range({_TRIALS}), (SELECT node FROM v ORDER BY node LIMIT 3) UNION SELECT t.trial, live.dst, slot + 1 FROM t JOIN live ON live.trial = t.trial AND live.src = t.node WHERE slot + 1 < (SELECT count(*) FROM v)), s AS MATERIALIZED (SELECT trial, node, min(slot) slot FROM t GROUP BY trial, node)"


def _trace(s, d, model="ic"):
    start = s.createDataFrame([(x,) for x in _smallest(s, d, "W2")], "node long")
    return diffusion.simulate(_weighted(s, d, "W2", model if isinstance(model, str) else "ic")[0], start, _TRIALS, model)


add("forward_ic_slots", f"{_SLOTS} SELECT trial, node, slot FROM s")(lambda s, d: _trace(s, d))
add("cascade_curve", f"{_SLOTS}, c AS (SELECT slot, count(*) n_new FROM s GROUP BY slot) SELECT slot, n_new, (sum(n_new) OVER (ORDER BY slot))::BIGINT n_cum FROM c")(lambda s, d: diffusion.cascade_curve(_trace(s, d)))


def _threshold_process(seeds: str, trials: int, slots: int) -> str:
    """Slot by slot on the trade graph: a nation is active once the weights of its active in-neighbours exceed its coin."""
    e = f"e AS MATERIALIZED (SELECT src, dst, ({O.ONE} // sum(flow) OVER (PARTITION BY dst) * flow)::BIGINT p48 FROM ({O.FLOW}))"
    out = [e, f"a0 AS MATERIALIZED (SELECT range trial, node, 0 slot FROM range({trials}), ({seeds}))"]
    for i in range(1, slots + 1):
        coin = O.coin("'flt'", "'42'", "trial", "dst")
        out.append(f"a{i} AS MATERIALIZED (SELECT * FROM a{i - 1} UNION ALL SELECT trial, dst, {i} FROM (SELECT trial, dst, sum(p48) w FROM a{i - 1} JOIN e ON src = node GROUP BY trial, dst) WHERE w > {coin} AND (trial, dst) NOT IN (SELECT trial, node FROM a{i - 1}))")
    return f"WITH {', '.join(out)} SELECT trial, node, slot::INTEGER slot FROM a{slots}"


add("forward_lt", _threshold_process("SELECT unnest([1, 2])::BIGINT node", 10, 25))(lambda s, d: diffusion.simulate(_weighted(s, d, "W6", "lt")[0], s.createDataFrame([(1,), (2,)], "node long"), 10, "lt"))

# the mean RR size is the mean spread of a random node: both sides, drawn independently
_from_roots = f"t AS (SELECT rr trial, node FROM roots UNION SELECT t.trial, e.dst FROM t JOIN e ON e.src = t.node WHERE {O.coin(chr(39) + 'fic' + chr(39), chr(39) + '42' + chr(39), 't.trial', 'e.src', 'e.dst')} < e.p48)"
_eps = f"WITH RECURSIVE {O.samples('W2', 'ic', THETA)}, {_from_roots} SELECT round((SELECT count(*) FROM r) / {THETA}, 6) eps, round((SELECT count(*) FROM t) / {THETA}, 6) spread"


@add("rr_eps_both_ways", _eps)
def _both_ways(s, d):
    w, nodes = _weighted(s, d, "W2")
    sampled = metrics.rr_stats(rrset.sample(w, nodes, 0, THETA)).select(F.col("mean_size").alias("eps"))
    return sampled.crossJoin(metrics.eps_by_simulation(w, nodes, THETA).select("spread"))  # one row each


# a triggering model of one's own, through every plan
_all = f"WITH RECURSIVE {O.graph_ctes('W2')}, {O.walks('all', '300')}"
for _plan in ("local", "relational"):
    add(f"rr_trigger_{_plan}", f"{_all} SELECT rr, node FROM r")(lambda s, d, p=_plan: rrset.to_rows(_rr_all(s, d, p)))


def _rr_all(s, d, plan):
    w, nodes = _weighted(s, d, "W2")
    return rrset.sample(w, nodes, 0, 300, weights.all_or_none(), plan)


_f_all = f"WITH RECURSIVE {O.graph_ctes('W2')}, t AS (SELECT range trial, node FROM range({_TRIALS}), (SELECT node FROM v ORDER BY node LIMIT 3) UNION SELECT t.trial, e.dst FROM t JOIN e ON e.src = t.node WHERE {O.coin(chr(39) + 'all' + chr(39), chr(39) + '42' + chr(39), 't.trial', 'e.dst')} < {O.ONE // 2})"
add("forward_trigger", f"{_f_all} SELECT trial, node FROM t")(lambda s, d: _trace(s, d, weights.all_or_none()).select("trial", "node"))


@add("rr_subset_plans")
def _subset_plans(s, d):
    """The subset generator on a broadcast and on a partitioned graph: the same RR sets, so no difference either way."""
    w, nodes = _weighted(s, d, "W2")
    one = settle(rrset.sample(w, nodes, 0, 60, generator="subset", plan="local").select("rr", "nodes"))
    two = settle(rrset.sample(w, nodes, 0, 60, generator="subset", plan="relational").select("rr", "nodes"))
    return s.createDataFrame([(one.count(), one.exceptAll(two).count(), two.exceptAll(one).count())], "rr_sets long, only_local long, only_relational long")


# guarantees held against optima
#: Quarters of the day as sets 1 to 4, and what happened in them by day and group of users; no more than 3,100 elements.
_OPT = "WITH m AS MATERIALIZED (SELECT DISTINCT hour(ts) // 6 + 1 set_id, day(ts) * 100 + user_id % 100 elem_id FROM events)"


def _quarters(s, d):
    ts = F.col("ts").cast("timestamp")
    return tables.table(s, d, "events").select((F.floor(F.hour(ts) / 6) + 1).cast("long").alias("set_id"), (F.dayofmonth(ts) * 100 + F.col("user_id") % 100).cast("long").alias("elem_id")).distinct()


@add("approx_ratio", f"{_OPT}, {O.greedy('SELECT * FROM m', 2)} SELECT max(covered) greedy, (SELECT max(c) FROM (SELECT (SELECT count(DISTINCT elem_id) FROM m WHERE set_id IN (a, b)) c FROM range(1, 5) x(a), range(1, 5) y(b))) optimum, round(max(covered) / (SELECT max(c) FROM (SELECT (SELECT count(DISTINCT elem_id) FROM m WHERE set_id IN (a, b)) c FROM range(1, 5) x(a), range(1, 5) y(b))), 6) ratio, true AS reached FROM gall")
def _approx(s, d):
    member = settle(_quarters(s, d))
    got, best = C.ed_greedy(member, 2).covered, C.exact_max(member, 2)[1]
    share = metrics.approx_ratio(got, best)
    return s.createDataFrame([(got, best, round(share, 6), share >= B.E1)], "greedy long, optimum long, ratio double, reached boolean")


_tails = f"{_wid}, p AS (SELECT avg(size) a, avg(width) b, (SELECT count(*) FROM v) n, (SELECT count(*) FROM e) m FROM z)"


@add("bounds_tails", f"{_tails} SELECT g gamma, round(least(1, exp(-g * g * 1e6 * a / (2 * n * (1 + g / 3)))), 9) size, round(least(1, exp(-g * g * 1e6 * b / (2 * m * (1 + g / 3)))), 9) width, round(exp(-100.0 / (2 * 50.0 + 2 * 1.0 * 10 / 3)), 12) martingale FROM p, (SELECT unnest([0.01, 0.05, 0.1])::DOUBLE g)")
def _bounds_tails(s, d):
    """Tails at a million RR sets whose mean size and width are those of a sample of W2."""
    w, nodes = _weighted(s, d, "W2")
    a, b = rrset.sample(w, nodes, 0, THETA).agg(F.avg(F.size("nodes")), F.avg("width")).first()
    n, m = nodes.count(), w.count()
    return s.createDataFrame([(g, round(B.size_tail(10**6, a, g, n), 9), round(B.width_tail(10**6, b, g, m), 9), round(B.martingale_tail(50.0, 1.0, 10.0), 12)) for g in (0.01, 0.05, 0.1)], "gamma double, size double, width double, martingale double")


@add("x_repetitions")
def _repetitions(s, d):
    """Ten seeds: mean and spread of the maximiser's estimate and sample size."""
    ready = _weighted(s, d, "W2")

    def one(seed: int) -> dict:
        r = maximize.maximize_influence(*ready, ImParams(k=5, epsilon=0.5, seed=seed))
        return {"spread": r.spread, "rr_sets": r.theta}

    got = metrics.repeat(one, 10)
    return s.createDataFrame([(got["runs"], got["spread"], got["spread_sd"], got["rr_sets"], got["rr_sets_sd"])], "runs int, spread double, spread_sd double, rr_sets double, rr_sets_sd double")


# communication and time, as measured
@add("x_comm_by_shard")
def _by_shard(s, d):
    got = C.ed_greedy(settle(_rr(s, d, "W2").repartition(4)), 5)
    rows = [(r["round"], r["shard"], r["tuples"], r["bytes"]) for r in metrics.comm_by_shard(got)]
    return s.createDataFrame(rows, "round int, shard int, tuples long, bytes long")


@add("x_breakdown")
def _breakdown(s, d):
    """Seconds of one run by phase: drawing, selecting, and what tasks spent on data for other tasks."""
    ready, p = _weighted(s, d, "W1"), ImParams(k=10, epsilon=0.5)
    timer, since = metrics.RunTimer("W1", s.sparkContext.defaultParallelism), metrics.next_stage(s)
    with timer.phase("total"):
        r = maximize.maximize_influence(*ready, p)
    timer.rows += [(timer.run, name, timer.shards, r.seconds[name]) for name in ("generate", "select")]
    timer.rows.append((timer.run, "communicate", timer.shards, metrics.stage_costs(s, since)["transfer_seconds"] / timer.shards))
    return timer.frame(s)


# experiments beyond the fixed sample size
_degree = "round(2 * count(*) / (SELECT count(*) FROM ({n})), 4)"
_every = " UNION ALL ".join(f"SELECT '{g}' graph, '{'undirected' if g == 'W8' else 'directed'}' kind, (SELECT count(*) FROM ({O.NODES[g]})) n, count(*) m, coalesce((SELECT max(c) FROM (SELECT count(*) c FROM ({O.W[g]}) GROUP BY dst)), 0) max_indeg, {_degree.format(n=O.NODES[g])} mean_degree FROM ({O.W[g]})" for g in workloads.GRAPHS)
add("x_datasets_all", _every)(lambda s, d: workloads.datasets(s, d, workloads.GRAPHS))
_run_sizes = f"WITH RECURSIVE {O.two_phase('W2', 'ic', 5, 0.5)} SELECT 'W2' graph, (SELECT theta FROM fin) rr_sets, (SELECT count(*) FROM r2) total_size, (SELECT max(covered) FROM gall) coverage"
add("x_rr_sizes_of_runs_w2", _run_sizes)(lambda s, d: workloads.rr_sizes_of_runs(s, d, ("W2",), k=5, coin="md5").select("graph", "rr_sets", "total_size", "coverage"))
add("x_rr_sizes_of_runs")(workloads.rr_sizes_of_runs)
add("x_cover_cores")(workloads.cover_cores)

# layouts and sinks
_cover("cover_postings_k10", lambda s, d: C.ed_greedy(C.build_postings(graphs.incidence(s, d, "custpart"), 4, f"{shared_folder(s)}/postings-{uuid.uuid4().hex}"), 10, layout="rows"), O.cover_greedy("custpart", 10))
_cover("cover_incidence_rows_k10", lambda s, d: C.ed_greedy(_member(s, d, "near_W1"), 10, layout="rows"), O.cover_greedy("near_W1", 10))


@add("sink_seeds", O.cover_greedy("custpart", 10))
def _seeds_sink(s, d):
    path = f"{shared_folder(s)}/seeds-{uuid.uuid4().hex}"
    tables.write_seeds(C.ed_greedy(_member(s, d, "custpart"), 10).frame(s), path)
    return s.read.schema(tables.SEED_SCHEMA).parquet(path)


@add("sink_bucketed_edges", f"SELECT dst node, count(*) indeg FROM ({O.W['W2']}) GROUP BY dst")
def _bucketed(s, d):
    name = f"edges_{uuid.uuid4().hex}"
    rows = tables.bucket_edges(graphs.graph(s, d, "W2"), name, 8, f"{shared_folder(s)}/{name}")
    return rows.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))


# extensions
@add("im_multi_objective")
def _multi(s, d):
    """Share of each market segment's RR sets that seeds for all segments cover, beside those of the plain greedy."""
    rr = settle(_rr(s, d, "W1"))
    groups = tables.table(s, d, "customer").select(F.col("c_custkey").alias("node"), F.col("c_mktsegment").alias("goal"))
    _, fair = maximize.multi_objective(rr, groups, 10)
    plain = C.ed_greedy(rr, 10).ids
    own = rr.join(groups, rr.root == groups.node).groupBy("goal").agg((F.count_if(F.arrays_overlap("nodes", C.ids_column(plain))) / F.count("*")).alias("plain"))
    both = own.join(s.createDataFrame(list(fair.items()), "goal string, fair double"), "goal")
    return both.select("goal", F.round("plain", 6).alias("plain"), F.round("fair", 6).alias("fair"))


@add("im_revenue_w2")
def _revenue(s, d):
    rows = maximize.revenue(*_weighted(s, d, "W2"), [(1.0, 1.0), (2.0, 0.8), (4.0, 0.5)], 1000, coin="md5")
    return s.createDataFrame([tuple(r.values()) for r in rows], "price double, seeds long, buyers double, revenue double")

__all__ = ["QUERIES", "SQL"]
