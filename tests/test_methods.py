"""Worked examples, equalities between plans and strategies, bounds, and properties of samples."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.config import ImParams
from reachcover.functions import bounds as B
from reachcover.functions import hashing
from reachcover.operators import coresets, diffusion, metrics, rrset, weights
from reachcover.operators import coverage as C
from reachcover.plans import maximize, workloads
from reachcover.session import settle
from reachcover.sources import graphs, tables


def edges(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long")


def ids(spark, values):
    return spark.createDataFrame([(v,) for v in values], "node long")


def sets_of(rr):
    return {r.rr: tuple(r.nodes) for r in rr.select("rr", "nodes").collect()}


@pytest.fixture(scope="module")
def w2(spark, sf):
    return workloads.weighted_graph(spark, sf, "W2", "lt")


def test_worked_examples(spark):
    got = {r.name: r.value for r in workloads.worked_examples(spark).collect()}
    assert got["spread_ic_1"] == pytest.approx(3.664) and got["spread_lt_1"] == pytest.approx(3.9)
    assert got["rr_ic_1_3_4"] == pytest.approx(0.14) and got["rr_lt_1_3_4"] == pytest.approx(0.2)
    assert (got["cover_1"], got["cover_1_4"], got["greedy_2"], got["optimum_2"]) == (3, 4, 6, 6)


def test_numpy_hashes_equal_spark(spark):
    g = np.random.default_rng(1)
    rows = g.integers(-(2**63), 2**63 - 1, (200, 3), dtype=np.int64)
    df = spark.createDataFrame([tuple(map(int, r)) for r in rows], "rr long, src long, dst long")
    for backend in ("md5", "xx64"):
        want = [r.c for r in df.select("rr", hashing.coin48("ic", 7, F.col("rr"), F.col("src"), F.col("dst"), backend=backend).alias("c")).collect()]
        assert hashing.coins("ic", 7, rows[:, 0], rows[:, 1], rows[:, 2], backend=backend).tolist() == want
        pos = np.abs(rows[:, 0] // 2)
        want = [r.i for r in spark.createDataFrame([(int(x),) for x in pos], "rr long").select(hashing.root_index(7, F.col("rr"), 97, backend).alias("i")).collect()]
        assert hashing.roots(7, pos, 97, backend).tolist() == want


@pytest.mark.parametrize("model", ["ic", "lt"])
@pytest.mark.parametrize("coin", ["md5", "xx64"])
def test_plans_and_shards_give_the_same_sets(spark, w2, model, coin):
    w, nodes = w2
    one = sets_of(rrset.sample(w, nodes, 0, 40, model, "local", shards=1, coin=coin))
    assert one == sets_of(rrset.sample(w, nodes, 0, 40, model, "local", shards=7, coin=coin))
    assert one == sets_of(rrset.sample(w, nodes, 0, 40, model, "relational", coin=coin))


def test_store_extends_by_new_ids_only(spark, w2, tmp_path):
    w, nodes = w2
    store = rrset.RRStore(spark, w, nodes, path=str(tmp_path / "rr"), coin="xx64")
    store.extend(30)
    first = sets_of(store.all())
    assert store.extend(30) is None
    assert store.extend(50).count() == 20
    both = sets_of(store.all())
    assert len(both) == 50 and all(both[k] == v for k, v in first.items())


def test_edge_cases(spark):
    nodes = ids(spark, range(5))
    none = weights.lt_intervals(weights.reciprocal_indegree(edges(spark, [])))
    assert all(len(s) == 1 for s in sets_of(rrset.sample(none, nodes, 0, 20)).values())
    path = weights.lt_intervals(weights.constant(edges(spark, [(0, 1), (1, 2), (2, 3)]), 1.0))
    for m in ("ic", "lt"):
        rows = rrset.sample(path, ids(spark, range(4)), 0, 30, m).collect()
        assert all(list(r.nodes) == list(range(r.root + 1)) and r.width == r.root for r in rows)
    ring = weights.lt_intervals(weights.constant(edges(spark, [(i, (i + 1) % 5) for i in range(5)]), 1.0))
    for m in ("ic", "lt"):
        assert all(len(s) == 5 for s in sets_of(rrset.sample(ring, nodes, 0, 10, m)).values())
    star = weights.from_column(spark.createDataFrame([(0, i, 1.0) for i in range(1, 5)] + [(i, 0, 0.0) for i in range(1, 5)], "src long, dst long, p double"), "p")
    assert C.ed_greedy(rrset.sample(star, nodes, 0, 60), 1).ids == [0]


def test_normalise_and_densify(spark):
    raw = spark.createDataFrame([(1, 1), (1, 2), (1, 2), (None, 3), (2, 1)], "src long, dst long")
    assert sorted(map(tuple, graphs.normalize(raw).collect())) == [(1, 2), (2, 1)]
    dense, e = tables.densify(spark.createDataFrame([("b", "a"), ("c", "b")], "src string, dst string"))
    assert [(r.node, r.idx) for r in dense.orderBy("idx").collect()] == [("a", 0), ("b", 1), ("c", 2)]
    assert sorted(map(tuple, e.collect())) == [(1, 0), (2, 1)]


def test_threshold_weights_are_checked(spark):
    bad = weights.from_column(spark.createDataFrame([(1, 3, 0.7), (2, 3, 0.5)], "src long, dst long, p double"), "p")
    with pytest.raises(ValueError):
        weights.lt_intervals(bad)
    assert weights.lt_intervals(bad, "rescale").agg(F.max("hi48")).first()[0] <= hashing.ONE


@pytest.mark.parametrize("name", ["custpart", "suppcust", "userkind", "pagelink", "near_W1"])
def test_strategies_agree(spark, sf, name):
    m = settle(graphs.incidence(spark, sf, name).select(F.col("set_id").cast("long").alias("set_id"), F.xxhash64("elem_id").alias("elem_id")))
    want = C.seq_greedy(m, 6).steps
    assert C.ed_greedy(m, 6, "block", 8).steps == want
    assert C.ed_greedy(m, 6, "step").steps == want
    assert C.ed_greedy(m, 6, driver_nodes=0).steps == want
    assert C.gather_greedy(m, 6)[0].steps == want
    assert [s[2] for s in want] == sorted((s[2] for s in want), reverse=True)
    assert C.coverage(m, [s[1] for s in want]) == want[-1][3]


def test_ties_padding_and_stops(spark):
    m = spark.createDataFrame([(0, "a"), (0, "b"), (1, "c"), (1, "d"), (2, "a"), (2, "c")], "set_id long, elem_id string")
    assert C.ed_greedy(m, 2).ids == [0, 1]
    assert C.ed_greedy(m, 3).ids == [0, 1] and C.ed_greedy(m, 3, pad=True).ids == [0, 1, 2]
    assert C.ed_greedy(m, 2, target=1).ids == [0]
    assert C.ed_greedy(m, 2, min_gain=3).ids == []
    costs = spark.createDataFrame([(0, 5.0), (1, 1.0), (2, 1.0)], "node long, cost double")
    assert C.budgeted_greedy(m, costs, 2.0).ids == [1, 2]
    assert C.ed_greedy(m.limit(0), 2).ids == []


def test_greedy_guarantee_and_schemes(spark, sf):
    m = settle(graphs.incidence(spark, sf, "suppcust"))
    best = C.exact_max(m, 3)[1]
    ours = C.ed_greedy(m, 3)
    assert ours.covered >= B.E1 * best
    for scheme in (lambda: coresets.two_round(m, 3, 4), lambda: coresets.random_two_round(m, 3, 4), lambda: coresets.large_coreset(m, 3, 4), lambda: coresets.multi_round_pool(m, 3, 4)):
        assert scheme().covered >= B.E1**2 / 3 * best
    assert coresets.threshold_scaling(m, 3, 0.1).covered >= (B.E1 - 0.1) * best


def test_core_sets_lose_on_the_adversarial_instance(spark):
    m = settle(workloads.adversarial(spark))
    ours, theirs = C.ed_greedy(m, 4), coresets.two_round(m, 4, 4)
    assert ours.ids == [0, 21, 22, 23] and ours.covered == 67
    assert theirs.covered == 40 and metrics.coverage_ratio(m, ours, theirs) == pytest.approx(40 / 67)


def test_bounds():
    assert B.lambda_prime(150, 5, 0.5, 9.79945e-8) == pytest.approx(28921.304, rel=1e-5)
    assert B.lambda_star(150, 5, 0.5, 9.79945e-8) == pytest.approx(68030.142, rel=1e-5)
    d = B.delta_prime(1500, 10, 0.5, 1 / 1500)
    assert d == pytest.approx(5.38509e-10, rel=1e-4)
    assert math.ceil(B.lambda_star(1500, 10, 0.5, d)) * d <= 1 / 1500
    assert B.delta_prime(1500, 10, 0.5, 0.1, "plain") == 0.1


def test_eps_identity_and_balance(spark, w2):
    w, nodes = w2
    rr = settle(rrset.sample(w, nodes, 0, 400))
    r = metrics.eps(rr, nodes.count()).first()
    assert r.eps == pytest.approx(r.eps_from_singles, abs=1e-5)
    assert metrics.balance(rr, 4).agg(F.sum("sets")).first()[0] == 400


def test_spread_estimates_agree(spark):
    g = settle(workloads.example_graph(spark))
    rr = rrset.sample(g, ids(spark, [1, 2, 3, 4]), 0, 4000, coin="xx64")
    e = rrset.estimate_spread(rr, [1], 4).first()
    assert abs(e.spread - 3.664) < 2.1 * e.half_width
    f = diffusion.estimate_spread(diffusion.simulate(g, ids(spark, [1]), 600)).first()
    assert abs(f.spread - 3.664) < 2.1 * f.half_width
    lt = weights.lt_intervals(g)
    f = diffusion.estimate_spread(diffusion.simulate(lt, ids(spark, [1]), 600, "lt")).first()
    assert abs(f.spread - 3.9) < max(2.1 * f.half_width, 0.05)


def test_subset_sampling_has_the_same_distribution(spark):
    e = [(i, 100 + j) for i in range(20) for j in range(3)]
    nodes = ids(spark, [*range(20), 100, 101, 102])
    for w in (weights.reciprocal_indegree(edges(spark, e)), weights.trivalency(edges(spark, e), 1, (0.5, 0.2, 0.05))):
        a, b = (metrics.rr_stats(rrset.sample(w, nodes, 0, 6000, generator=k, coin="xx64")).first().mean_size for k in ("bfs", "subset"))
        assert a == pytest.approx(b, rel=0.05)


@pytest.mark.parametrize("run", [maximize.maximize_influence, maximize.sequential, maximize.holdout, maximize.paired_bounds])
def test_maximisers_reach_the_guarantee(spark, run):
    g, nodes = settle(workloads.example_graph(spark)), ids(spark, [1, 2, 3, 4])
    r = run(g, nodes, ImParams(k=1, epsilon=0.3))
    assert diffusion.exact_spread(g, r.seeds.ids) >= (B.E1 - 0.3) * 3.664


def test_result_is_independent_of_shards(spark, w2):
    w, nodes = w2
    got = {tuple(maximize.maximize_influence(w, nodes, ImParams(k=3, epsilon=0.5, shards=s)).seeds.ids) for s in (1, 3)}
    assert len(got) == 1


def test_limits_are_enforced(spark, w2):
    w, nodes = w2
    with pytest.raises(ValueError):
        rrset.to_csr(w, nodes, limit=100)
    with pytest.raises(ValueError):
        C.gather_greedy(rrset.sample(w, nodes, 0, 50), 2, limit=3)
    with pytest.raises(ValueError):
        maximize.maximize_influence(w, nodes, ImParams(k=3, epsilon=0.1, max_rr=10))
    assert rrset.choose_plan(10, 1000) == "local" and rrset.choose_plan(10**6, 1000) == "relational"


def test_heuristics_and_extensions(spark, w2):
    w, nodes = w2
    e = w.select("src", "dst")
    assert maximize.degree_heuristic(e, 3).count() == 3
    assert maximize.community_degree(e, nodes, 3, 2).count() == 3
    assert maximize.path_heuristic(w, 2).count() == 2
    rr = settle(rrset.sample(w, nodes, 0, 200))
    n = nodes.count()
    assert maximize.minimize_seeds(rr, n, n / 2).covered >= 100
    assert maximize.profit(rr, n, n).ids == []
    targets = nodes.select("node", F.when(F.col("node") == 3, 5).otherwise(0).cast("long").alias("weight"))
    got, value = maximize.targeted(w, nodes, targets, 50, ImParams(k=1))
    assert value == 5.0 and rrset.root_rows(nodes, 0, 50, weights=targets).where("root <> 3").count() == 0
