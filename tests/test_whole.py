"""Registered queries do the whole job of their workloads."""

from reachcover.operators import coresets
from reachcover.operators import coverage as C
from reachcover.plans import catalog, workloads


def test_experiments_run_over_all_graphs_and_shards(spark, sf, monkeypatch):
    ran = []
    monkeypatch.setattr(workloads, "weighted_graph", lambda *a: None)
    monkeypatch.setattr(workloads, "im_run", lambda s, d, name, p, algorithm="two_phase", ready=None: ran.append((name, p.model, p.generator, algorithm, p.shards, p.k)) or {"graph": name, "spread": 1.0, "seconds_total": 1.0})
    for query, model, generator, shards in (("x_im_ic_scaling", "ic", "bfs", (1, 2, 4)), ("x_im_ic_cores", "ic", "bfs", (1, 2, 4, 8, 16, 64)), ("x_im_subset_cores", "ic", "subset", (1, 4)), ("x_im_lt_scaling", "lt", "bfs", (1, 4))):
        ran.clear()
        catalog.QUERIES[query](spark, sf)
        want = {(g, model, generator, "two_phase", s, 50) for g in ("W1", "W2", "W3") for s in shards} | {(g, model, generator, "sequential", None, 50) for g in ("W1", "W2", "W3")}
        assert set(ran) == want, query
    ran.clear()
    assert catalog.QUERIES["x_defaults_sweep"](spark, sf).count() == 6
    assert len(ran) == 60 and {r[5] for r in ran} == {5, 10, 50}


def test_cover_experiments_run_over_all_instances_and_parts(spark, sf, monkeypatch):
    ran = []
    monkeypatch.setattr(workloads.graphs, "incidence", lambda s, d, name: name)
    monkeypatch.setattr(workloads, "settle", lambda x: x)
    monkeypatch.setattr(C, "ed_greedy", lambda member, k, strategy="block": ran.append((member, strategy, k)) or C.Greedy())
    monkeypatch.setattr(C, "seq_greedy", lambda member, k: ran.append((member, "sequential", k)) or C.Greedy())
    monkeypatch.setattr(coresets, "two_round", lambda member, k, parts, kappa=None: ran.append((member, parts, k)) or C.Greedy())
    catalog.QUERIES["x_cover_scaling"](spark, sf)
    names = {"near_W1", "near_W2", "near_W3", "custpart", "suppcust", "doctoken", "pagelink", "userkind"}
    assert set(ran) == {(n, a, 50) for n in names for a in ("block", "step", "sequential", 4)}
    ran.clear()
    catalog.QUERIES["x_cover_ratio"](spark, sf)
    assert {r for r in ran if r[1] != "block"} == {(n, l, 50) for n in ("near_W1", "near_W2", "near_W3") for l in (1, 4, 16, 64)}


def test_population_is_counted(spark, sf):
    n = workloads.graphs.nodes_of(spark, sf, "W2").count()
    assert n != 150
    row = catalog.QUERIES["estimate_spread_rr"](spark, sf).first()
    assert row.spread == round(n * row.covered / row.theta, 6)
    assert {r.dense_bytes for r in catalog.QUERIES["x_comm"](spark, sf).collect()} == {8 * n * 4}
    rr = catalog.QUERIES["rr_arrays_rows"](spark, sf).count()
    seeds = catalog.QUERIES["im_minimize_seeds_w2"](spark, sf).orderBy("step").collect()
    assert all(r.covered < 40.0 * rr / n for r in seeds[:-1])
    gains = catalog.QUERIES["im_profit_w2"](spark, sf).collect()
    assert all(n * r.gain / rr >= 4.0 for r in gains)


def test_set_and_join_queries_reach_all_id_classes(spark, sf):
    users = {r.user_id for r in workloads.graphs.table(spark, sf, "events").select("user_id").distinct().collect()}
    assert {r.user_id for r in catalog.QUERIES["set_whole_union_distinct"](spark, sf).collect()} == users
    reached = {r.dst for r in catalog.QUERIES["join_frontier_region_merge"](spark, sf).collect()}
    assert len({v % 100 for v in reached}) > 1
    edges = workloads.graphs.graph(spark, sf, "W1").collect()
    got = catalog.QUERIES["join_full_whole"](spark, sf).collect()
    assert {r.node for r in got} == {v for e in edges for v in (e.src, e.dst)}
