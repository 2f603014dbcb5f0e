"""The distributed greedy in each layout, with every limit forced, against the sequential one."""

from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.operators import coresets, metrics
from reachcover.operators import coverage as C
from reachcover.plans import maximize, workloads
from reachcover.session import settle


@pytest.fixture(scope="module")
def member(spark):
    g = np.random.default_rng(8)
    rows = {(int(s), int(e)) for s, e in zip(g.zipf(1.4, 6000) % 300, g.integers(0, 900, 6000))}
    return settle(spark.createDataFrame(sorted(rows), "set_id long, elem_id long").repartition(5))


@pytest.fixture(scope="module")
def want(member):
    return C.seq_greedy(member, 25).steps


def limits(monkeypatch, **changes):
    monkeypatch.setattr(C, "CONF", replace(C.CONF, **changes))


@pytest.mark.parametrize("block", [1, 2, 8, 2048])
def test_any_block_gives_the_sequential_sets(member, want, block):
    assert C.ed_greedy(member, 25, block=block).steps == want


def test_rows_tables_and_arrays(member, want):
    assert C.ed_greedy(member, 25, layout="rows").steps == want
    assert C.ed_greedy(member, 6, driver_nodes=10).steps == want[:6]
    assert C.ed_greedy(C.as_arrays(member).repartition(7), 25).steps == want


def test_too_many_patterns_halve_the_block(member, want, monkeypatch):
    limits(monkeypatch, max_patterns=1)
    assert C.ed_greedy(member, 25).steps == want
    assert C.ed_greedy(member, 8, layout="rows").steps == want[:8]


def test_long_lists_stay_rows(member, want, monkeypatch):
    limits(monkeypatch, list_limit=3)
    assert isinstance(C.ArrayElements.of_member(member), C.RowElements)
    assert C.ed_greedy(member, 25).steps == want


def test_tuples_summed_up_before_they_leave(member, want, monkeypatch):
    limits(monkeypatch, driver_nodes=400)  # 300 sets on the driver, but not 300 from each shard
    assert C.ed_greedy(member, 25).steps == want


def test_covered_elements_are_shed(member, want, monkeypatch):
    monkeypatch.setattr(C.ArrayElements, "SHED", 2)
    assert C.ed_greedy(member, 25, block=8).steps == want


def test_weights_and_candidates(spark, member):
    weights = spark.createDataFrame([(e, 1 + e % 7) for e in range(900)], "elem_id long, weight long")
    plain = C.ed_greedy(member, 8, layout="rows", weights=weights).steps
    assert C.ed_greedy(member, 8, weights=weights).steps == plain and plain[0][2] > C.seq_greedy(member, 1).steps[0][2]
    some = spark.createDataFrame([(s,) for s in range(0, 300, 3)], "node long")
    got = C.ed_greedy(member, 5, candidates=some)
    only = C.seq_greedy(member.join(some.withColumnRenamed("node", "set_id"), "set_id"), 5)
    assert got.steps == only.steps


def test_gather_limit(member, monkeypatch):
    limits(monkeypatch, gather_limit=10)
    for run in (lambda: C.seq_greedy(member, 2), lambda: C.gather_greedy(member, 2), lambda: coresets.two_round(member, 2, 4)):
        with pytest.raises(ValueError, match="gather limit"):
            run()


def plain_thresholds(member, k, epsilon):
    sets = {}
    for r in member.collect():
        sets.setdefault(r.set_id, set()).add(r.elem_id)
    tau = first = max(map(len, sets.values()))
    done, out = set(), []
    while len(out) < k and tau >= epsilon * first / k:
        for s in sorted(sets):
            if len(out) < k and len(sets[s] - done) >= tau:
                out.append(s)
                done |= sets[s]
        tau *= 1 - epsilon
    return out, len(done)


def test_threshold_scaling_equals_plain(member):
    sets, covered = plain_thresholds(member, 12, 0.2)
    got = coresets.threshold_scaling(member, 12, 0.2)
    assert got.ids == sets and got.covered == covered
    assert coresets.threshold_scaling(member.limit(0), 12, 0.2).steps == []


def test_what_shards_sent_is_counted(member):
    got = C.ed_greedy(C.as_arrays(member).repartition(4), 25, block=64)
    rows = metrics.comm_by_shard(got)
    assert rows and {r["shard"] for r in rows} == {0, 1, 2, 3}
    per = {}
    for r in rows:
        per[r["round"]] = per.get(r["round"], 0) + r["tuples"]
    dense = {r["round"]: r for r in metrics.comm(got, 300, 4)}
    assert all(16 * n == dense[k]["sparse_bytes"] for k, n in per.items())
    assert sum(per.values()) >= sum(r["tuples"] for r in dense.values())


def test_repeat_of_numbers_and_of_rows():
    assert metrics.repeat(float, 3) == {"runs": 3, "mean": 1.0, "sd": 1.0}
    got = metrics.repeat(lambda s: {"a": s, "name": "x"}, 3)
    assert got == {"runs": 3, "a": 1.0, "a_sd": 1.0}


def test_multi_objective_lifts_the_worst_audience(spark, sf):
    from reachcover.operators import rrset

    w, nodes = workloads.weighted_graph(spark, sf, "W1")
    rr = settle(rrset.sample(w, nodes, 0, 800, coin="xx64"))
    groups = nodes.withColumn("goal", F.when(F.col("node") % 10 == 0, "few").otherwise("many"))
    _, shares = maximize.multi_objective(rr, groups, 3)
    hit = F.arrays_overlap("nodes", C.ids_column(C.ed_greedy(rr, 3).ids))
    plain = {r.goal: r.s for r in rr.join(groups, rr.root == groups.node).groupBy("goal").agg((F.count_if(hit) / F.count("*")).alias("s")).collect()}
    assert set(shares) == {"few", "many"} and min(shares.values()) >= min(plain.values())


def test_revenue_stops_where_a_seed_costs_more_than_it_brings(spark, sf):
    w, nodes = workloads.weighted_graph(spark, sf, "W2")
    rows = maximize.revenue(w, nodes, [(1.0, 1.0), (100.0, 0.0)], 600)
    by_price = {r["price"]: r for r in rows}
    # nobody passes it on at the high price: what is left is the sampling error of the estimate
    assert abs(by_price[100.0]["buyers"]) < 3 and rows[0]["revenue"] == max(r["revenue"] for r in rows)
    n, theta = nodes.count(), 600
    from reachcover.operators import rrset

    steps = C.ed_greedy(rrset.sample(w, nodes, 0, theta), 50).steps
    worth = [s for s in steps if n * s[2] / theta > 2.0]  # price * (gain - 1) > gift
    assert by_price[1.0]["seeds"] == len(worth)


def test_candidates_of_the_simulated_greedy_share_their_coins(spark):
    g = workloads.example_graph(spark)
    got = maximize.monte_carlo_greedy(g, spark.range(1, 5).toDF("node"), 2, 60)
    assert got[0][0] == 1 and len(got) == 2 and got[1][1] >= got[0][1]
