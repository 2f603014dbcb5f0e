"""The subset generator and triggering models under every plan, numbering without one task, and marginals of a replayed stream."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.operators import diffusion, metrics, rrset, weights
from reachcover.plans import workloads
from reachcover.session import settle
from reachcover.sources import graphs, tables
from reachcover.streaming import events as ev


def sets_of(rr):
    return {r.rr: tuple(r.nodes) for r in rr.select("rr", "nodes").collect()}


def edges(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long")


@pytest.fixture(scope="module")
def mixed(spark, sf):
    """Edges whose probabilities differ by powers of two within a head, some of them 1 and 0."""
    e = graphs.graph(spark, sf, "W2").withColumn("q", F.element_at(F.array(*[F.lit(x) for x in (1.0, 0.3, 0.04, 0.005, 0.0)]), (F.pmod(F.hash("src", "dst"), F.lit(5)) + 1).cast("int")))
    return settle(weights.from_column(e, "q")), settle(graphs.nodes_of(spark, sf, "W2"))


def test_subset_generator_under_both_plans(mixed):
    w, nodes = mixed
    one = sets_of(rrset.sample(w, nodes, 0, 50, generator="subset", plan="local"))
    assert one == sets_of(rrset.sample(w, nodes, 0, 50, generator="subset", plan="relational"))
    assert one == sets_of(rrset.sample(w, nodes, 0, 50, generator="subset", plan="local", shards=7))


def test_subset_generator_draws_each_edge_with_its_probability(spark):
    probs = [1.0, 0.5, 0.49, 0.3, 0.12, 0.1, 0.03, 0.0]
    star = spark.createDataFrame([(i + 1, 0, p) for i, p in enumerate(probs)], "src long, dst long, q double")
    nodes = spark.createDataFrame([(i,) for i in range(len(probs) + 1)], "node long")
    root = spark.range(20_000).select(F.col("id").alias("rr"), F.lit(0).cast("long").alias("root"))
    rr = rrset.sample(weights.from_column(star, "q"), nodes, 0, 20_000, generator="subset", roots_from=root)
    hits = {r.node: r.n for r in rr.select(F.explode("nodes").alias("node")).groupBy("node").agg(F.count("*").alias("n")).collect()}
    for i, p in enumerate(probs):
        assert abs(hits.get(i + 1, 0) / 20_000 - p) <= 4 * np.sqrt(p * (1 - p) / 20_000) + 1e-12
    both = rr.select(F.array_contains("nodes", F.lit(2).cast("long")).alias("a"), F.array_contains("nodes", F.lit(3).cast("long")).alias("b"))
    assert abs(both.where("a and b").count() / 20_000 - 0.5 * 0.49) < 0.015  # edges of one head are independent


def test_equal_probabilities_are_one_group_a_head(spark, sf):
    w, nodes = workloads.weighted_graph(spark, sf, "W2")
    g = rrset.to_csr(w, nodes)
    q = rrset.subset_groups(g)
    assert len(q.size) == int((np.diff(g.ptr) > 0).sum()) and sorted(q.edge) == list(range(len(g.p48)))
    r = rrset.sample(w, nodes, 0, 500, generator="subset").agg(F.sum("touched").alias("t"), F.sum("width").alias("w")).first()
    assert r.t < r.w


def test_own_triggering_model_through_every_plan(spark, sf):
    w, nodes = workloads.weighted_graph(spark, sf, "W2")
    model = weights.all_or_none(0.3)
    one = sets_of(rrset.sample(w, nodes, 0, 60, model, "local"))
    assert one == sets_of(rrset.sample(w, nodes, 0, 60, model, "relational"))
    bare = weights.TriggerModel("bare", model.live)  # without a walk it runs under the relational plan
    assert one == sets_of(rrset.sample(w, nodes, 0, 60, bare))


@pytest.mark.parametrize("model", ["ic", "lt", "own"])
def test_mean_size_is_the_mean_spread_of_a_random_node(spark, sf, model):
    w, nodes = workloads.weighted_graph(spark, sf, "W2", "lt")
    kind = weights.all_or_none(0.05) if model == "own" else model
    sizes = metrics.rr_stats(rrset.sample(w, nodes, 0, 4000, kind, coin="xx64")).first().mean_size
    row = metrics.eps_by_simulation(w, nodes, 2000, kind, seed=5, coin="xx64").first()
    assert row.trials == 2000 and abs(sizes - row.spread) < 4 * row.half_width


def test_numbered_rows_and_running_totals(spark):
    g = np.random.default_rng(2)
    rows = [(int(a), int(b), int(w)) for a, b, w in zip(g.integers(0, 5, 3000), g.permutation(3000), g.integers(0, 9, 3000))]
    got = tables.numbered(spark.createDataFrame(rows, "a long, b long, w long").repartition(7), ["a", "b"], "w").collect()
    total = 0
    for k, (r, want) in enumerate(zip(sorted(got, key=lambda r: r.idx), sorted(rows))):
        total += want[2]
        assert (r.idx, r.a, r.b, r.w, r.upto) == (k, *want, total)
    assert len(got) == 3000
    assert tables.numbered(spark.createDataFrame([], "a long, w long"), ["a"], "w").count() == 0


def test_weighted_roots_follow_their_weights(spark):
    weight = spark.createDataFrame([(1, 1), (2, 0), (3, 700), (4, 299)] + [(i, 0) for i in range(5, 50)], "node long, weight long")
    roots = rrset.root_rows(weight.select("node"), 0, 4000, 3, "xx64", weights=weight)
    n = {r.root: r.c for r in roots.groupBy("root").agg(F.count("*").alias("c")).collect()}
    assert sum(n.values()) == 4000 and set(n) <= {1, 3, 4} and abs(n[3] / 4000 - 0.7) < 0.03


def test_a_replayed_batch_counts_once(spark, tmp_path, monkeypatch):
    """Each batch is handed over twice, as after a failure between its end and its commit."""
    folder = tmp_path / "in"
    for k in range(3):
        spark.createDataFrame([(i % 4, 10 * k + i) for i in range(6 + k)], "set_id long, elem_id long").write.parquet(str(folder / f"part{k}"))
    stream = spark.readStream.schema("set_id long, elem_id long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(folder))
    seen = []

    class Writer:
        def __init__(self, inner):
            self.inner = inner

        def foreachBatch(self, f):
            return self.inner.foreachBatch(lambda batch, n: (f(batch, n), f(batch, n))[0])

    class Twice:
        sparkSession = spark

        @property
        def writeStream(self):
            inner = stream.writeStream

            class W:
                def outputMode(self, mode):
                    return Writer(inner.outputMode(mode))

            return W()

    ev.stream_marginals(Twice(), seen.append, str(tmp_path / "state")).awaitTermination()
    got = {r.node: r.cover for r in seen[-1].collect()}
    rows = spark.read.schema("set_id long, elem_id long").option("recursiveFileLookup", True).parquet(str(folder)).groupBy("set_id").count().collect()
    assert got == {r.set_id: r["count"] for r in rows} and len(seen) >= 4


def test_simulation_by_own_seeds_and_shared_coins(spark):
    g = workloads.example_graph(spark)
    start = spark.createDataFrame([(t, 1) for t in range(80)], "trial long, node long")
    own = {(r.trial, r.node) for r in diffusion.simulate(g, start, 40, worlds=40).collect()}
    assert {n for t, n in own if t == 3} == {n for t, n in own if t == 43}
