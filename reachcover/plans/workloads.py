"""The experiments on the given tables. Each gives one row a (graph, model, shards, k, epsilon, algorithm)."""

from __future__ import annotations

import time
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import ImParams
from ..operators import coresets, weights
from ..operators import coverage as C
from ..operators import diffusion, metrics, rrset
from ..session import settle
from ..sources import graphs
from . import maximize

COLUMNS = ["graph", "model", "shards", "k", "epsilon", "algorithm", "rr_sets", "total_size", "edges_examined", "coins", "seconds_total", "seconds_generate", "seconds_compute", "seconds_communicate", "tuples", "bytes", "rounds", "coverage", "spread", "ratio"]
TYPES = "graph string, model string, shards int, k int, epsilon double, algorithm string, rr_sets long, total_size long, edges_examined long, coins long, seconds_total double, seconds_generate double, seconds_compute double, seconds_communicate double, tuples long, bytes long, rounds int, coverage long, spread double, ratio double"


def frame(spark: SparkSession, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(r.get(c) for c in COLUMNS) for r in rows], TYPES)


def weighted_graph(spark: SparkSession, sf_dir: str, name: str, model: str = "ic") -> tuple[DataFrame, DataFrame]:
    edges = graphs.graph(spark, sf_dir, name)
    w = weights.flow_share({"W6": graphs.trade_flows, "W7": graphs.dialog_flows}[name](spark, sf_dir)) if name in ("W6", "W7") else weights.reciprocal_indegree(edges)
    return weights.lt_intervals(w) if model == "lt" else settle(w), settle(graphs.nodes_of(spark, sf_dir, {"W8": "W1"}.get(name, name.rstrip("s"))))


#: All graphs, for the table of their sizes.
GRAPHS = ("W1", "W2", "W3", "W4", "W5", "W6", "W7", "W8")


def datasets(spark: SparkSession, sf_dir: str, names: tuple = ("W1", "W2", "W3", "W6")) -> DataFrame:
    """Size and mean degree of each graph."""
    out = None
    for name in names:
        row = graphs.graph_stats(graphs.graph(spark, sf_dir, name), graphs.nodes_of(spark, sf_dir, {"W8": "W1"}.get(name, name.rstrip("s")))).withColumn("graph", F.lit(name)).withColumn("kind", F.lit("undirected" if name == "W8" or name.endswith("s") else "directed"))
        out = row if out is None else out.unionByName(row)
    return out.select("graph", "kind", "n", "m", "max_indeg", "mean_degree")


def rr_sizes(spark: SparkSession, sf_dir: str, names: tuple = ("W1", "W2", "W3"), theta: int = 1500, model: str = "ic", coin: str = "md5") -> DataFrame:
    """Number and total size of RR sets at a fixed sample size."""
    rows = []
    for name in names:
        w, nodes = weighted_graph(spark, sf_dir, name, model)
        r = rrset.sample(w, nodes, 0, theta, model, coin=coin).agg(F.count("*").alias("c"), F.sum(F.size("nodes")).alias("s"), F.sum("width").alias("w"), F.sum("touched").alias("t")).first()
        rows.append({"graph": name, "model": model, "algorithm": "sample", "rr_sets": r.c, "total_size": r.s, "edges_examined": r.w, "coins": r.t})
    return frame(spark, rows)


def rr_sizes_of_runs(spark: SparkSession, sf_dir: str, names: tuple = ("W1", "W2", "W3"), model: str = "ic", k: int = 10, epsilon: float = 0.5, coin: str = "xx64") -> DataFrame:
    """Number and total size of RR sets at the sample size that the maximiser itself arrives at."""
    rows = []
    for name in names:
        w, nodes = weighted_graph(spark, sf_dir, name, model)
        r = maximize.maximize_influence(w, nodes, ImParams(k=k, epsilon=epsilon, model=model, coin=coin))
        s = r.store.all().agg(F.count("*").alias("c"), F.sum(F.size("nodes")).alias("s"), F.sum("width").alias("w"), F.sum("touched").alias("t")).first()
        rows.append({"graph": name, "model": model, "k": k, "epsilon": epsilon, "algorithm": "two_phase", "rr_sets": s.c, "total_size": s.s, "edges_examined": s.w, "coins": s.t, "coverage": r.seeds.covered, "spread": round(r.spread, 6)})
    return frame(spark, rows)


def im_run(spark: SparkSession, sf_dir: str, name: str, p: ImParams, algorithm: str = "two_phase", ready=None) -> dict:
    w, nodes = ready or weighted_graph(spark, sf_dir, name, p.model)
    since, t = metrics.next_stage(spark), time.time()
    r = {"two_phase": maximize.maximize_influence, "sequential": maximize.sequential, "holdout": maximize.holdout, "paired_bounds": maximize.paired_bounds}[algorithm](w, nodes, p)
    total = time.time() - t
    costs = metrics.stage_costs(spark, since)
    shards = p.shards or spark.sparkContext.defaultParallelism
    s = r.store.all().agg(F.sum(F.size("nodes")).alias("s"), F.sum("width").alias("w"), F.sum("touched").alias("t")).first()
    tuples = sum(x["tuples"] for x in r.trace)
    return {"graph": name, "model": p.model, "shards": 1 if algorithm == "sequential" else shards, "k": p.k, "epsilon": p.epsilon, "algorithm": algorithm + ("+subset" if p.generator == "subset" else ""), "rr_sets": r.theta, "total_size": s.s, "edges_examined": s.w, "coins": s.t, "seconds_total": total, "seconds_generate": r.seconds["generate"], "seconds_compute": r.seconds["select"], "seconds_communicate": costs["transfer_seconds"] / shards, "tuples": tuples, "bytes": costs["shuffle_bytes"] + costs["result_bytes"], "rounds": len(r.trace), "coverage": r.seeds.covered, "spread": r.spread, "ratio": r.seeds.covered / max(1, r.theta)}


def im_scaling(spark: SparkSession, sf_dir: str, names: tuple = ("W1", "W2", "W3"), model: str = "ic", generator: str = "bfs", shards: tuple = (1, 2, 4), k: int = 50, epsilon: float = 0.5) -> DataFrame:
    rows = []
    for name in names:
        ready = weighted_graph(spark, sf_dir, name, model)
        p = ImParams(k=k, epsilon=epsilon, model=model, generator=generator)
        rows.append(im_run(spark, sf_dir, name, p, "sequential", ready))
        rows += [im_run(spark, sf_dir, name, replace(p, shards=s), ready=ready) for s in shards]
    return frame(spark, rows)


def im_ic_scaling(spark, sf_dir, **o) -> DataFrame:
    return im_scaling(spark, sf_dir, **o)


def im_ic_cores(spark, sf_dir, shards=(1, 2, 4, 8, 16, 64), **o) -> DataFrame:
    return im_scaling(spark, sf_dir, shards=shards, **o)


def im_subset_cores(spark, sf_dir, shards=(1, 4), **o) -> DataFrame:
    return im_scaling(spark, sf_dir, generator="subset", shards=shards, **o)


def im_lt_scaling(spark, sf_dir, shards=(1, 4), **o) -> DataFrame:
    return im_scaling(spark, sf_dir, model="lt", shards=shards, **o)


def cover_scaling(spark: SparkSession, sf_dir: str, names: tuple = ("near_W1", "near_W2", "near_W3", "custpart", "suppcust", "doctoken", "pagelink", "userkind"), k: int = 50, shards: int = 4) -> DataFrame:
    """Seconds and coverage of the element-distributed greedy (both strategies), the core-set greedy and the sequential one."""
    rows = []
    for name in names:
        member = settle(graphs.incidence(spark, sf_dir, name))
        for algorithm, run in {"block": lambda: C.ed_greedy(member, k), "step": lambda: C.ed_greedy(member, k, "step"), "two_round": lambda: coresets.two_round(member, k, shards), "sequential": lambda: C.seq_greedy(member, k)}.items():
            t = time.time()
            got = run()
            rows.append({"graph": name, "shards": shards, "k": k, "algorithm": algorithm, "seconds_total": time.time() - t, "rounds": len(got.rounds), "coverage": got.covered, "tuples": sum(r["tuples"] for r in got.rounds)})
    return frame(spark, rows)


def cover_cores(spark: SparkSession, sf_dir: str, names: tuple = ("near_W1", "near_W3", "custpart"), k: int = 50, shards: tuple = (1, 2, 4, 8, 16, 64)) -> DataFrame:
    """Coverage by number of shards: seconds, tuples and bytes of ours, seconds and coverage of the core-sets on as many parts."""
    rows = []
    for name in names:
        lists = settle(C.as_arrays(graphs.incidence(spark, sf_dir, name)))
        member = settle(graphs.incidence(spark, sf_dir, name))
        t = time.time()
        base = C.seq_greedy(member, k)
        rows.append({"graph": name, "shards": 1, "k": k, "algorithm": "sequential", "seconds_total": time.time() - t, "coverage": base.covered, "ratio": 1.0})
        for l in shards:  # noqa: E741
            dealt = settle(lists.repartition(l))
            for algorithm, run in {"block": lambda: C.ed_greedy(dealt, k), "two_round": lambda: coresets.two_round(member, k, l)}.items():
                since, t = metrics.next_stage(spark), time.time()
                got = run()
                seconds, costs = time.time() - t, metrics.stage_costs(spark, since)
                sent = sum(sum(r.get("sent", {}).values()) for r in got.rounds)
                rows.append({"graph": name, "shards": l, "k": k, "algorithm": algorithm, "seconds_total": seconds, "seconds_communicate": costs["transfer_seconds"] / l, "rounds": len(got.rounds), "tuples": sent, "bytes": costs["shuffle_bytes"] + costs["result_bytes"], "coverage": got.covered, "ratio": round(got.covered / max(1, base.covered), 6)})
    return frame(spark, rows)


def cover_ratio(spark: SparkSession, sf_dir: str, names: tuple = ("near_W1", "near_W2", "near_W3"), k: int = 50, parts: tuple = (1, 4, 16, 64), kappas: tuple = (1.0, 0.5)) -> DataFrame:
    """Coverage of the two-round core-set greedy over ours, by number of parts and core-set size (share of k)."""
    rows = []
    for name in names:
        member = settle(graphs.incidence(spark, sf_dir, name))
        ours = C.ed_greedy(member, k)
        for l in parts:  # noqa: E741
            for share in kappas:
                got = coresets.two_round(member, k, l, kappa=-(-int(k * share) // 1))
                rows.append({"graph": name, "shards": l, "k": k, "epsilon": share, "algorithm": "two_round", "coverage": got.covered, "ratio": round(got.covered / max(1, ours.covered), 6)})
    return frame(spark, rows)


def defaults_sweep(spark: SparkSession, sf_dir: str, name: str = "W2", ks: tuple = (5, 10, 50), epsilons: tuple = (0.5, 0.3), times: int = 10) -> DataFrame:
    """The maximiser over k and epsilon, averaged over seeds."""
    ready, rows = weighted_graph(spark, sf_dir, name), []
    for k in ks:
        for e in epsilons:
            first: list[dict] = []

            def one(seed: int, k=k, e=e, first=first) -> dict:
                first.append(im_run(spark, sf_dir, name, ImParams(k=k, epsilon=e, seed=42 + seed), ready=ready))
                return first[-1]

            mean = metrics.repeat(one, times)
            rows.append(first[0] | {c: mean[c] for c in ("seconds_total", "seconds_generate", "seconds_compute", "seconds_communicate", "spread") if c in mean})
    return frame(spark, rows)


#: Fixed values of the worked examples: (src, dst, p) of the four-node graph, and the six RR sets.
EXAMPLE_EDGES = [(1, 2, 1.0), (1, 3, 1.0), (1, 4, 0.4), (2, 4, 0.3), (3, 4, 0.2)]
EXAMPLE_SETS = [[1], [2], [1, 3], [2, 3], [1, 4], [2, 4]]


def example_graph(spark: SparkSession) -> DataFrame:
    return weights.from_column(spark.createDataFrame(EXAMPLE_EDGES, "src long, dst long, p double"), "p")


def example_rr(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i + 1, n) for i, n in enumerate(EXAMPLE_SETS)], "rr long, nodes array<long>")


def worked_examples(spark: SparkSession, sf_dir: str = "") -> DataFrame:
    """name, value of the worked examples, computed by enumeration and by greedy."""
    g, rows = example_graph(spark), []
    for model in ("ic", "lt"):
        for v in (1, 2, 3, 4):
            rows.append((f"spread_{model}_{v}", round(diffusion.exact_spread(g, [v], model), 9)))
        dist = {tuple(r.nodes): r.prob for r in diffusion.exact_rr(g, 4, model).collect()}
        rows.append((f"rr_{model}_1_3_4", round(dist.get((1, 3, 4), 0.0), 9)))
    rr = example_rr(spark)
    member = rr.select(F.explode("nodes").alias("set_id"), F.col("rr").alias("elem_id"))
    got = C.ed_greedy(rr, 2)
    rows += [("cover_1", float(C.coverage(member, [1]))), ("cover_1_4", float(C.coverage(member, [1, 4]))), ("greedy_2", float(got.covered)), ("optimum_2", float(C.exact_max(member, 2)[1]))]
    return spark.createDataFrame(rows, "name string, value double")


def adversarial(spark: SparkSession) -> DataFrame:
    """An instance on which core-sets lose: one set X of 40, its tens spread over three parts of mod 4 with private tens behind."""
    rows = [(0, e) for e in range(40)]
    for p in (1, 2, 3):
        for j in range(4):
            rows += [(4 * (j + 1) + p, 10 * j + e) for e in range(10)]
            rows += [(4 * (j + 5) + p, 1000 + 100 * p + 10 * j + e) for e in range(9)]
    return spark.createDataFrame(pd.DataFrame(rows, columns=["set_id", "elem_id"]))


ALL = {f.__name__: f for f in (datasets, rr_sizes, rr_sizes_of_runs, im_ic_scaling, im_ic_cores, im_subset_cores, im_lt_scaling, cover_scaling, cover_cores, cover_ratio, defaults_sweep, worked_examples)}
__all__ = ["ALL", *ALL, "adversarial", "metrics"]
