"""Propagation probabilities: p as a double, p48 = p * 2^48 as the integer threshold of a coin, and for the linear threshold
model the interval lo48 … hi48 of each in-edge on its head's line."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import ONE, coin48, coins
from ..session import settle


def reciprocal_indegree(edges: DataFrame) -> DataFrame:
    """p = 1 / in-degree of the head, the experiments' setting; the count is summed before its shuffle, so hubs do no harm."""
    deg = edges.groupBy("dst").agg(F.count("*").alias("indeg"))
    return edges.join(deg, "dst").select("src", "dst", "indeg", (1 / F.col("indeg")).alias("p"), F.expr(f"{ONE}L div indeg").alias("p48"))


def _with_p(edges: DataFrame, p: Column) -> DataFrame:
    deg = edges.groupBy("dst").agg(F.count("*").alias("indeg"))
    rows = edges.withColumn("p", p).join(deg, "dst")
    return rows.select("src", "dst", "indeg", "p", F.least(F.floor(F.col("p") * ONE), F.lit(ONE)).cast("long").alias("p48"))


def constant(edges: DataFrame, p: float) -> DataFrame:
    return _with_p(edges, F.lit(float(p)))


def from_column(edges: DataFrame, col: str) -> DataFrame:
    return _with_p(edges, F.col(col).cast("double"))


def trivalency(edges: DataFrame, seed: int = 42, values: tuple[float, ...] = (0.1, 0.01, 0.001), backend: str = "md5") -> DataFrame:
    """A seeded choice of one of the values for each edge."""
    pick = coin48("tri", seed, F.col("src"), F.col("dst"), backend=backend) % len(values)
    return _with_p(edges, F.element_at(F.array(*[F.lit(v) for v in values]), (pick + 1).cast("int")))


def flow_share(flows: DataFrame) -> DataFrame:
    """p = share of the head's inflow, in integers: p48 = (2^48 div inflow) * flow."""
    total = flows.groupBy("dst").agg(F.sum("flow").alias("inflow"), F.count("*").alias("indeg"))
    return flows.join(total, "dst").select("src", "dst", "indeg", (F.col("flow") / F.col("inflow")).alias("p"), (F.expr(f"{ONE}L div inflow") * F.col("flow")).alias("p48"))


def lt_check(weighted: DataFrame) -> DataFrame:
    """Heads whose in-weights sum to more than one."""
    return weighted.groupBy("dst").agg(F.sum("p48").alias("sum48")).where(F.col("sum48") > ONE)


def lt_intervals(weighted: DataFrame, on_violation: str = "error") -> DataFrame:
    """Adds rank, lo48, hi48 by tail order within each head. The rows are settled, and checked as they were settled, so `weighted` is
    worked out once."""
    rows = weighted
    if on_violation != "error":
        rows = rows.join(lt_check(rows), "dst", "left").withColumn("p48", F.when(F.col("sum48").isNull(), F.col("p48")).otherwise(F.floor(F.col("p48") / F.col("sum48") * ONE).cast("long"))).withColumn("p", F.col("p48") / ONE).drop("sum48")
    w = Window.partitionBy("dst").orderBy("src")
    rows = settle(rows.withColumn("rank", (F.row_number().over(w) - 1).cast("long")).withColumn("hi48", F.sum("p48").over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow))))
    if on_violation == "error" and not lt_check(rows).isEmpty():
        raise ValueError("in-weights of a node sum to more than 1")
    return rows.withColumn("lo48", F.col("hi48") - F.col("p48"))


class TriggerModel:
    """A triggering model: each head draws the set of tails that trigger it.

    `live` is the live-edge predicate over (world, seed, coin backend), the edge's columns src, dst, p48 and `columns`. It is all that
    the relational plan and the forward simulation need. `walk(csr, rr, v, seed, backend)` gives the live in-edges of heads v
    in numpy, (row, edge, coins), for the local plan.
    """

    def __init__(self, name: str, live: Callable[[Column, int, str], Column], columns: tuple[str, ...] = (), walk: Callable | None = None):
        self.name, self.live, self.columns, self.walk = name, live, columns, walk


def _ic(rr: Column, seed: int, backend: str) -> Column:
    return coin48("ic", seed, rr, F.col("src"), F.col("dst"), backend=backend) < F.col("p48")


def _lt(rr: Column, seed: int, backend: str) -> Column:
    coin = coin48("lt", seed, rr, F.col("dst"), backend=backend)
    return (F.col("lo48") <= coin) & (coin < F.col("hi48"))


def all_or_none(share: float = 0.5) -> TriggerModel:
    """A model that is neither of the two: a head is triggered by all its in-neighbours with one probability, else by none."""
    cut = int(share * ONE)

    def walk(g, rr, v, seed, backend):
        ok = coins("all", seed, rr, g.nodes[v], backend=backend) < cut
        count = np.where(ok, g.ptr[v + 1] - g.ptr[v], 0)
        row = np.repeat(np.arange(len(v)), count)
        at = np.repeat(g.ptr[v] - np.cumsum(count) + count, count) + np.arange(int(count.sum()))
        return row, at, len(v)

    return TriggerModel("all", lambda world, seed, backend: coin48("all", seed, world, F.col("dst"), backend=backend) < cut, walk=walk)


MODELS = {"ic": TriggerModel("ic", _ic), "lt": TriggerModel("lt", _lt, ("lo48", "hi48"))}


def model_of(model: str | TriggerModel) -> TriggerModel:
    return model if isinstance(model, TriggerModel) else MODELS[model]
