"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import functions as F

    from reachcover.config import ImParams
    from reachcover.operators import coresets, metrics, rrset
    from reachcover.operators import coverage as C
    from reachcover.plans import maximize, workloads
    from reachcover.session import local, settle
    from reachcover.sources import graphs

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), int(os.environ.get("BENCH_CPUS", "8"))
    spark = local(cpus, partitions=cpus, memory=os.environ.get("BENCH_MEMORY", "6g"))
    seconds: dict[str, float] = {}
    detail: dict[str, object] = {}

    def run(name, f):
        t = time.time()
        out = f()
        seconds[name] = round(time.time() - t, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)
        return out

    def warm_up():
        small = os.path.join(os.path.dirname(sf_dir.rstrip("/")), "sf0.001")
        if os.path.isdir(small):
            w, nodes = workloads.weighted_graph(spark, small, "W1")
            rr = settle(rrset.sample(w, nodes, 0, 200, coin="xx64"))
            C.ed_greedy(rr, 5), C.seq_greedy(rr, 5)

    run("warm_up", warm_up)
    ic = run("graph_w1_ic", lambda: workloads.weighted_graph(spark, sf_dir, "W1"))
    lt = run("graph_w1_lt", lambda: workloads.weighted_graph(spark, sf_dir, "W1", "lt"))
    theta = 10_000
    for model, (w, nodes) in (("ic", ic), ("lt", lt)):
        for generator in ("bfs", "subset") if model == "ic" else ("bfs",):
            for shards in (1, cpus) if generator == "bfs" else (cpus,):
                rr = run(f"rr_{model}_{generator}_{shards}", lambda: settle(rrset.sample(w, nodes, 0, theta, model, generator=generator, shards=shards, coin="xx64")))
                if shards == cpus:
                    r = rr.agg(F.sum(F.size("nodes")).alias("s"), F.sum("width").alias("w"), F.sum("touched").alias("t")).first()
                    one, many = seconds.get(f"rr_{model}_{generator}_1", 0.0), seconds[f"rr_{model}_{generator}_{cpus}"]
                    detail[f"rr_{model}_{generator}"] = {"rr_sets": theta, "total_size": r.s, "edges_into": r.w, "coins": r.t, "speedup": round(one / many, 2), "efficiency": round(one / many / cpus, 2), "balance": [round(x.size_over_mean, 3) for x in metrics.balance(rr, cpus).collect()]}
                    if generator == "bfs":
                        got = run(f"cover_{model}_block_k50", lambda: C.ed_greedy(rr, 50))
                        seq = run(f"cover_{model}_seq_k50", lambda: C.seq_greedy(rr, 50))
                        assert got.steps == seq.steps
                        detail[f"cover_{model}"] = {"covered": got.covered, "rounds": len(got.rounds), "tuples": sum(x["tuples"] for x in got.rounds), "tuples_dense": 15_000 * cpus * 50}
    p = ImParams(k=50, epsilon=0.5)
    for name, f in (("im_ic_two_phase", lambda: maximize.maximize_influence(*ic, p)), ("im_ic_subset", lambda: maximize.maximize_influence(*ic, ImParams(k=50, epsilon=0.5, generator="subset"))), ("im_lt_two_phase", lambda: maximize.maximize_influence(*lt, ImParams(k=50, epsilon=0.5, model="lt"))), ("im_ic_sequential", lambda: maximize.sequential(*ic, p))):
        r = run(name, f)
        detail[name] = {"rr_sets": r.theta, "spread": round(r.spread, 1), "generate": round(r.seconds["generate"], 2), "select": round(r.seconds["select"], 2)}
    member = run("near_w1", lambda: settle(graphs.incidence(spark, sf_dir, "near_W1")))
    ours = run("cover_near_w1_block_k50", lambda: C.ed_greedy(member, 50))
    run("cover_near_w1_seq_k50", lambda: C.seq_greedy(member, 50))
    ratios = {}
    for parts in (4, 16, 64):
        for kappa in (50, 25):
            got = run(f"core_set_l{parts}_k{kappa}", lambda: coresets.two_round(member, 50, parts, kappa=kappa))
            ratios[f"l{parts}_k{kappa}"] = round(got.covered / ours.covered, 4)
    detail["core_set_ratio"] = ratios
    seconds.pop("warm_up")
    detail["shuffle_bytes"] = metrics.shuffle_bytes(spark)
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf"), "detail": detail}))
    spark.stop()


if __name__ == "__main__":
    main()
