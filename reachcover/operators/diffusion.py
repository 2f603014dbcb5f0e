"""Forward simulation, its estimates, and exact spread by enumerating live-edge worlds."""

from __future__ import annotations

from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import coin48
from ..session import settle
from .weights import TriggerModel


def simulate(weighted: DataFrame, seeds: DataFrame, trials: int, model: str | TriggerModel = "ic", seed: int = 42, backend: str = "md5", max_slots: int = 10_000, worlds: int | None = None) -> DataFrame:
    """(trial, node, slot): who becomes active when; seeds(node) start at slot 0 of every trial, seeds(trial, node) of their own.

    Cascade model: each newly active node tries each inactive out-neighbour once, with one coin an edge and trial. Threshold
    model: a node becomes active once the weights of its active in-neighbours reach its threshold of the trial. Any other
    triggering model: an edge carries on if it is live in the trial's world. Trials with the same remainder by `worlds` share their coins.
    """
    spark = weighted.sparkSession
    if "trial" in seeds.columns:
        start = seeds.select("trial", "node").distinct()
    else:
        start = spark.range(trials).select(F.col("id").alias("trial")).crossJoin(F.broadcast(seeds.select("node").distinct()))
    active = settle(start.withColumn("slot", F.lit(0)))
    front, weight = active, None
    world = F.col("trial") if worlds is None else F.col("trial") % worlds
    own = model if isinstance(model, TriggerModel) else None
    graph = weighted.select("src", "dst", "p48", *(own.columns if own else ()))
    for slot in range(1, max_slots):
        if own is not None:
            reached = front.join(graph, front.node == graph.src).where(own.live(world, seed, backend)).select("trial", F.col("dst").alias("node")).distinct()
        elif model == "ic":
            tried = front.join(graph, front.node == graph.src).where(coin48("fic", seed, world, F.col("src"), F.col("dst"), backend=backend) < F.col("p48"))
            reached = tried.select("trial", F.col("dst").alias("node")).distinct()
        else:
            # weight that came in since the last slot is added to what each inactive node had
            fresh = front.join(graph, front.node == graph.src).groupBy("trial", F.col("dst").alias("node")).agg(F.sum("p48").alias("sum48"))
            weight = settle(fresh if weight is None else weight.unionByName(fresh).groupBy("trial", "node").agg(F.sum("sum48").alias("sum48")))
            reached = weight.where(F.col("sum48") > coin48("flt", seed, world, F.col("node"), backend=backend)).select("trial", "node")
        front = settle(reached.join(active, ["trial", "node"], "left_anti").withColumn("slot", F.lit(slot)))
        if front.isEmpty():
            return active
        active = settle(active.unionByName(front)) if slot % 5 == 0 else active.unionByName(front)
    return active


def estimate_spread(trace: DataFrame) -> DataFrame:
    """One row: trials, mean, sd and half width of the 95 % interval of the number of active nodes."""
    per = trace.groupBy("trial").agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("trials"), F.avg("n").alias("spread"), F.stddev("n").alias("sd")).withColumn("half_width", 1.96 * F.col("sd") / F.sqrt("trials"))


def estimate_spread_distributed(trace: DataFrame, workers: int) -> DataFrame:
    """The same mean from one partial sum a worker: trials are dealt over the workers and only (sum, trials) is merged."""
    part = trace.groupBy((F.col("trial") % workers).alias("worker")).agg(F.count("*").alias("active"), F.count_distinct("trial").alias("trials"))
    return part.agg(F.sum("trials").alias("trials"), (F.sum("active") / F.sum("trials")).alias("spread"))


def cascade_curve(trace: DataFrame) -> DataFrame:
    """slot, n_new, n_cum over all trials; the running sum is over as many rows as there are slots."""
    from pyspark.sql import Window

    per = trace.groupBy("slot").agg(F.count("*").alias("n_new"))
    return per.withColumn("n_cum", F.sum("n_new").over(Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, 0)))


def worlds(edges: list[tuple], model: str):
    """(probability, live edges) of every world of a tiny graph; edges (src, dst, p)."""
    if model == "ic":
        for bits in product((0, 1), repeat=len(edges)):
            yield float(np.prod([e[2] if b else 1 - e[2] for e, b in zip(edges, bits)])), [(e[0], e[1]) for e, b in zip(edges, bits) if b]
    else:
        heads = sorted({e[1] for e in edges})
        for pick in product(*[[None, *[e for e in edges if e[1] == h]] for h in heads]):
            prob = 1.0
            for h, e in zip(heads, pick):
                prob *= e[2] if e else 1 - sum(x[2] for x in edges if x[1] == h)
            yield prob, [(e[0], e[1]) for e in pick if e]


def reach(live: list[tuple], start: set) -> set:
    seen = set(start)
    while new := {b for a, b in live if a in seen} - seen:
        seen |= new
    return seen


#: Edges up to which all worlds are listed.
MAX_EDGES = 16


def _tiny(weighted: DataFrame) -> list[tuple]:
    rows = [(r.src, r.dst, r.p) for r in weighted.select("src", "dst", "p").limit(MAX_EDGES + 1).collect()]
    if len(rows) > MAX_EDGES:
        raise ValueError(f"worlds are listed for {MAX_EDGES} edges at most; counting them is #P-hard")
    return sorted(rows)


def exact_spread(weighted: DataFrame, seeds: list[int], model: str = "ic") -> float:
    return sum(p * len(reach(live, set(seeds))) for p, live in worlds(_tiny(weighted), model))


def exact_rr(weighted: DataFrame, root: int, model: str = "ic") -> DataFrame:
    """(nodes, prob): the exact distribution of the RR set of a root."""
    out: dict = {}
    for p, live in worlds(_tiny(weighted), model):
        key = tuple(sorted(reach([(b, a) for a, b in live], {root})))
        out[key] = out.get(key, 0.0) + p
    rows = [(list(k), round(v, 12)) for k, v in sorted(out.items()) if v > 0]
    return weighted.sparkSession.createDataFrame(pd.DataFrame(rows, columns=["nodes", "prob"]), "nodes array<long>, prob double")


def world_table(spark: SparkSession, edges: list[tuple]) -> DataFrame:
    """All live-edge worlds of a tiny edge list as a table (world, prob), by bit tests over a range."""
    w, prob = F.col("id"), F.lit(1.0)
    for k, (_, _, p) in enumerate(edges):
        prob = prob * F.when(F.shiftright(w, k).bitwiseAND(F.lit(1)) == 1, F.lit(p)).otherwise(F.lit(1 - p))
    return spark.range(1 << len(edges)).select(w.alias("world"), F.round(prob, 9).alias("prob"))
