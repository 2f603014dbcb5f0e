"""Cost and accuracy measures of collections, runs and comparisons."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .coverage import Greedy, coverage


def rr_stats(rr: DataFrame) -> DataFrame:
    """Number of RR sets, total size, mean and largest size."""
    return rr.agg(F.count("*").alias("rr_sets"), F.sum(F.size("nodes")).cast("long").alias("total_size"), F.round(F.avg(F.size("nodes")), 6).alias("mean_size"), F.max(F.size("nodes")).alias("max_size"))


def eps(rr: DataFrame, n: int) -> DataFrame:
    """Mean size, and the mean estimated spread of a single node over all n; the two are the same number on one collection."""
    count = rr.agg(F.count("*").alias("theta"), F.avg(F.size("nodes")).alias("mean_size"))
    single = rr.select(F.explode("nodes").alias("node")).groupBy("node").agg(F.count("*").alias("cover")).agg(F.sum("cover").alias("total"))
    return count.crossJoin(single).select(F.round("mean_size", 6).alias("eps"), F.round(F.lit(n) * F.col("total") / F.col("theta") / n, 6).alias("eps_from_singles"))  # one row each


def eps_by_simulation(weighted: DataFrame, nodes: DataFrame, trials: int, model="ic", seed: int = 42, coin: str = "md5") -> DataFrame:
    """trials, spread: mean spread of a single random node by forward simulation. It uses no RR set, so it can disagree with their mean size."""
    from .diffusion import estimate_spread, simulate
    from .rrset import root_rows

    start = root_rows(nodes, 0, trials, seed, coin).select(F.col("rr").alias("trial"), F.col("root").alias("node"))
    return estimate_spread(simulate(weighted, start, trials, model, seed, coin)).select("trials", F.round("spread", 6).alias("spread"), F.round("half_width", 6).alias("half_width"))


def ept(rr: DataFrame) -> DataFrame:
    """Mean number of edges into an RR set: the expected work of drawing one."""
    return rr.agg(F.round(F.avg("width"), 6).alias("ept"), F.sum("width").alias("total_width"))


def balance(rr: DataFrame, shards: int) -> DataFrame:
    """shard, sets, total_size, total_width with the largest share over the mean."""
    per = rr.groupBy((F.col("rr") % shards).alias("shard")).agg(F.count("*").alias("sets"), F.sum(F.size("nodes")).cast("long").alias("total_size"), F.sum("width").alias("total_width"))
    return per.withColumn("size_over_mean", F.round(F.col("total_size") / F.avg("total_size").over(Window.partitionBy()), 6))  # one row a shard


class RunTimer:
    """Seconds by phase; rows (run, phase, shards, seconds)."""

    def __init__(self, run: str, shards: int):
        self.run, self.shards, self.rows = run, shards, []

    @contextmanager
    def phase(self, name: str):
        t = time.time()
        yield
        self.rows.append((self.run, name, self.shards, time.time() - t))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(pd.DataFrame(self.rows, columns=["run", "phase", "shards", "seconds"]))


def _stages(spark: SparkSession) -> list:
    sc = spark.sparkContext
    empty, none = sc._jvm.java.util.ArrayList, sc._gateway.new_array(sc._jvm.double, 0)
    rows = sc._jsc.sc().statusStore().stageList(empty(), False, False, none, empty())
    return [rows.apply(i) for i in range(rows.size())]


def next_stage(spark: SparkSession) -> int:
    """Number that the next stage will have at least, as a mark for the two functions below."""
    return max((s.stageId() for s in _stages(spark)), default=-1) + 1


def shuffle_bytes(spark: SparkSession, since: int = 0) -> int:
    """Shuffle bytes written by stages from `since` on, from the status store."""
    return sum(int(s.shuffleWriteBytes()) for s in _stages(spark) if s.stageId() >= since)


def stage_costs(spark: SparkSession, since: int = 0) -> dict:
    """What the stages from `since` on cost: seconds in tasks, seconds in which tasks wrote, waited for or handed over what goes to
    other tasks or the driver, and the bytes of that."""
    out = {"tasks": 0, "task_seconds": 0.0, "transfer_seconds": 0.0, "shuffle_bytes": 0, "result_bytes": 0}
    for s in _stages(spark):
        if s.stageId() >= since:
            out["tasks"] += s.numCompleteTasks()
            out["task_seconds"] += s.executorRunTime() / 1e3
            out["transfer_seconds"] += s.shuffleWriteTime() / 1e9 + s.shuffleFetchWaitTime() / 1e3 + s.resultSerializationTime() / 1e3
            out["shuffle_bytes"] += int(s.shuffleWriteBytes())
            out["result_bytes"] += int(s.resultSize())
    return out


def comm(got: Greedy, n: int, shards: int) -> list[dict]:
    """Messages of each round: the tuples that the shards sent, of 16 bytes, against a dense vector of n counts from each shard."""
    return [{"round": r["round"], "accepted": r["accepted"], "tuples": r["tuples"], "sparse_bytes": 16 * (sum(r["sent"].values()) if r.get("sent") else r["tuples"]), "dense_bytes": 8 * n * shards} for r in got.rounds]


def comm_by_shard(got: Greedy) -> list[dict]:
    """round, shard, tuples, bytes: what each shard sent, counted where it was sent, before anything was summed up."""
    return [{"round": r["round"], "shard": shard, "tuples": n, "bytes": 16 * n} for r in got.rounds for shard, n in sorted(r.get("sent", {}).items())]


def speedup(timings: DataFrame, by: str = "cores") -> DataFrame:
    """timings(run, cores, seconds): speed-up over the run's smallest count and its share of the ideal."""
    w = Window.partitionBy("run").orderBy(by)
    base = F.first("seconds").over(w)
    scale = F.col(by) / F.first(by).over(w)
    return timings.withColumn("speedup", F.round(base / F.col("seconds"), 4)).withColumn("efficiency", F.round(base / F.col("seconds") / scale, 4))


def coverage_ratio(member: DataFrame, ours: Greedy, theirs: Greedy) -> float:
    return coverage(member, theirs.ids) / max(1, coverage(member, ours.ids))


def approx_ratio(value: float, optimum: float) -> float:
    return value / optimum if optimum else 1.0


def repeat(fn: Callable[[int], float | dict], times: int = 10) -> dict:
    """Mean and standard deviation of fn(seed) over seeds 0 … times-1; of each number where fn gives a dict of them."""
    got = [fn(s) for s in range(times)]
    rows = pd.DataFrame([x if isinstance(x, dict) else {"mean": float(x)} for x in got]).select_dtypes("number")
    sd = {("sd" if c == "mean" else f"{c}_sd"): (float(rows[c].std(ddof=1)) if times > 1 else 0.0) for c in rows}
    return {"runs": times, **{c: float(rows[c].mean()) for c in rows}, **sd}


def to_json(rows: list[dict]) -> str:
    return json.dumps(rows, default=float)
