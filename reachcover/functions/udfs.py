"""Python surface: vectorised scalar functions, an aggregate, table functions, and their SQL registration."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf


@pandas_udf(T.IntegerType())
def popcount(x: pd.Series) -> pd.Series:
    return x.map(lambda v: int(v & 0xFFFFFFFFFFFFFFFF).bit_count()).astype("int32")


@arrow_udf(T.DoubleType())
def jaccard(a: pa.Array, b: pa.Array) -> pa.Array:
    """Share of common members of two arrays; 0 for two empty ones."""
    out = []
    for x, y in zip(a.to_pylist(), b.to_pylist()):
        x, y = set(x or ()), set(y or ())
        out.append(len(x & y) / len(x | y) if x or y else 0.0)
    return pa.array(out, pa.float64())


@pandas_udf(T.LongType())
def covered_count(elem: pd.Series) -> int:
    """Distinct elements of a group, as an aggregate."""
    return int(elem.nunique())


@udtf(returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("node", T.LongType()), T.StructField("gain", T.LongType())]))
class GreedyCover:
    """greedy_cover(TABLE(member rows) , k): one machine's greedy over the table argument's (set_id, elem_id)."""

    def __init__(self):
        self.sets: dict = {}
        self.k = 0

    def eval(self, row, k: int):
        self.k = k
        self.sets.setdefault(row["set_id"], []).append(row["elem_id"])

    def terminate(self):
        from ..operators.coverage import local_greedy

        for i, (node, gain) in enumerate(local_greedy(self.sets, self.k)):
            yield i + 1, node, gain


@udtf(returnType=T.StructType([T.StructField("hop", T.IntegerType()), T.StructField("node", T.LongType())]))
class Walk:
    """rr_walk(root, in_neighbours, seed, rr): a threshold-model walk over a small graph given as a map head -> tails, all tails alike."""

    def eval(self, root: int, tails: dict, seed: int, rr: int):
        import hashlib

        seen, node, hop = set(), root, 0
        while node not in seen:
            seen.add(node)
            yield hop, node
            ways = sorted(tails.get(node) or [])
            if not ways:
                return
            coin = int(hashlib.md5(f"lt|{seed}|{rr}|{node}".encode()).hexdigest()[:12], 16)
            place = coin // ((1 << 48) // len(ways))
            if place >= len(ways):
                return
            node, hop = ways[place], hop + 1


def register(spark: SparkSession) -> None:
    spark.udf.register("popcount", popcount)
    spark.udf.register("jaccard", jaccard)
    spark.udf.register("covered_count", covered_count)
    spark.udtf.register("greedy_cover", GreedyCover)
    spark.udtf.register("rr_walk", Walk)


def views(spark: SparkSession, edges: DataFrame | None = None, rr: DataFrame | None = None, marginal: DataFrame | None = None) -> None:
    """SQL names of the relations: g_edges, g_rr, g_marginal."""
    for name, df in (("g_edges", edges), ("g_rr", rr), ("g_marginal", marginal)):
        if df is not None:
            df.createOrReplaceTempView(name)


def compare(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """key, n_a, n_b by co-grouping two tables."""

    def both(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        k = (x if len(x) else y)["k"].iloc[0]
        return pd.DataFrame({"k": [k], "n_a": [len(x)], "n_b": [len(y)]})

    x, y = a.select(F.col(key).alias("k")), b.select(F.col(key).alias("k"))
    return x.groupBy("k").cogroup(y.groupBy("k")).applyInPandas(both, "k long, n_a long, n_b long")
