"""Influence maximisers over growing RR collections: the two-phase maximiser, its variants, and references without samples."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import CONF, ImParams
from ..functions import bounds as B
from ..operators import coverage as C
from ..operators import diffusion, weights
from ..operators.rrset import RRStore
from ..operators.rrset import sample as rrset_sample
from ..session import settle


@dataclass
class Result:
    seeds: C.Greedy
    spread: float
    theta: int
    lower_bound: float
    trace: list[dict] = field(default_factory=list)
    seconds: dict = field(default_factory=dict)
    store: RRStore | None = None

    def trace_frame(self, spark) -> DataFrame:
        cols = ["round", "guess", "theta", "covered", "lb", "accepted"]
        return spark.createDataFrame(pd.DataFrame([[t[c] for c in cols] for t in self.trace], columns=cols), "round int, guess double, theta long, covered long, lb double, accepted boolean")


class Collection:
    """RR store with its marginals kept up to date from new RR sets only."""

    def __init__(self, weighted: DataFrame, nodes: DataFrame, p: ImParams, seed: int | None = None):
        if p.model == "lt" and "hi48" not in weighted.columns:
            weighted = weights.lt_intervals(weighted)
        options = dict(model=p.model, plan="local" if p.greedy == "seq" else p.plan, seed=p.seed if seed is None else seed, shards=p.shards, generator=p.generator, coin=p.coin)
        self.p, self.store, self.marginal = p, RRStore(nodes.sparkSession, weighted, nodes, **options), None
        self.n = nodes.count()
        self.seconds = {"generate": 0.0, "select": 0.0}

    def grow(self, want: int) -> None:
        if want > self.p.max_rr:
            raise ValueError(f"{want} RR sets are needed, over max_rr = {self.p.max_rr}; raise epsilon or max_rr")
        t = time.time()
        new = self.store.extend(want)
        if new is not None:
            self.marginal = self._merged(C.ArrayElements(new).marginals())
        self.seconds["generate"] += time.time() - t

    def _merged(self, count: DataFrame) -> DataFrame | pd.DataFrame:
        """Marginals with those of new RR sets added: on the driver while it may hold a number for each node, else a table."""
        if self.n > CONF.driver_nodes:
            return settle(count if self.marginal is None else C.merge_marginals(self.marginal, count))
        new = count.toArrow().to_pandas()
        return new if self.marginal is None else pd.concat([self.marginal, new]).groupby("node", as_index=False)["cover"].sum()

    def best_marginals(self, k: int) -> int:
        """Sum of the k largest marginals."""
        if isinstance(self.marginal, pd.DataFrame):
            return int(self.marginal["cover"].nlargest(k).sum())
        return self.marginal.orderBy(F.desc("cover")).limit(k).agg(F.sum("cover")).first()[0] or 0

    def greedy(self) -> C.Greedy:
        t = time.time()
        rr = self.store.all()
        got = C.seq_greedy(rr, self.p.k) if self.p.greedy == "seq" else C.ed_greedy(rr, self.p.k, self.p.greedy, self.p.block, start=self.marginal)
        self.seconds["select"] += time.time() - t
        return got


def lower_bound(collection: Collection, n: int, delta: float) -> tuple[float, list[dict]]:
    """Halving guesses of the best spread: accept a guess once the greedy set's estimate passes it by the search error."""
    p = collection.p
    e, trace = math.sqrt(2) * p.epsilon, []
    scale = B.lambda_prime(n, p.k, p.epsilon, delta)
    for t in range(1, B.search_rounds(n) + 1):
        guess = n / 2**t
        theta = math.ceil(scale / guess)
        collection.grow(theta)
        got = collection.greedy()
        spread = n * got.covered / theta
        ok = spread >= (1 + e) * guess
        trace.append({"round": t, "guess": guess, "theta": theta, "covered": got.covered, "lb": spread / (1 + e) if ok else 1.0, "accepted": ok, "tuples": sum(r["tuples"] for r in got.rounds)})
        if ok:
            return spread / (1 + e), trace
    return 1.0, trace


def maximize_influence(weighted: DataFrame, nodes: DataFrame, params: ImParams) -> Result:
    """Two phases: find a lower bound of the best spread, then draw the sample size it implies and select."""
    n, p = nodes.count(), params
    delta = B.delta_prime(n, p.k, p.epsilon, p.delta if p.delta is not None else 1 / n, p.delta_mode)
    own = Collection(weighted, nodes, p)
    lb, trace = lower_bound(own, n, delta)
    theta = max(math.ceil(B.lambda_star(n, p.k, p.epsilon, delta) / lb), own.store.have)
    own.grow(theta)
    got = own.greedy()
    trace.append({"round": len(trace) + 1, "guess": 0.0, "theta": theta, "covered": got.covered, "lb": lb, "accepted": True, "tuples": sum(r["tuples"] for r in got.rounds)})
    return Result(got, n * got.covered / theta, theta, lb, trace, own.seconds, own.store)


def sequential(weighted: DataFrame, nodes: DataFrame, params: ImParams) -> Result:
    """One machine: one partition of samples and the centralised greedy."""
    from dataclasses import replace

    return maximize_influence(weighted, nodes, replace(params, shards=1, greedy="seq"))


def holdout(weighted: DataFrame, nodes: DataFrame, params: ImParams) -> Result:
    """Doubling samples: select on one half, verify on the other, end when the combined error is within epsilon."""
    n, p = nodes.count(), params
    unit, rounds = B.holdout_constant(n, p.k, p.epsilon, p.delta if p.delta is not None else 1 / n)
    one, two = Collection(weighted, nodes, p), Collection(weighted, nodes, p, seed=p.seed + 1_000_003)
    trace = []
    for t in range(1, rounds + 1):
        theta = math.ceil(unit * 2 ** (t - 1))
        one.grow(theta)
        two.grow(theta)
        got = one.greedy()
        seen = two.store.all().where(F.arrays_overlap("nodes", C.ids_column(got.ids))).count()
        s1, s2 = n * got.covered / theta, n * seen / theta
        ok = seen >= 1 + (1 + p.epsilon) * unit and B.holdout_error(s1, s2, n, p.epsilon, t) <= p.epsilon
        trace.append({"round": t, "guess": s2, "theta": 2 * theta, "covered": got.covered, "lb": s2, "accepted": ok, "tuples": 0})
        if ok:
            break
    return Result(got, s2, 2 * theta, s2, trace, one.seconds, one.store)


def paired_bounds(weighted: DataFrame, nodes: DataFrame, params: ImParams) -> Result:
    """Two collections: the seeds' lower bound on one against the optimum's upper bound on the other, until the ratio is reached."""
    n, p = nodes.count(), params
    delta = p.delta if p.delta is not None else 1 / n
    most, theta, rounds = B.paired_plan(n, p.k, p.epsilon, delta)
    one, two = Collection(weighted, nodes, p), Collection(weighted, nodes, p, seed=p.seed + 1_000_003)
    trace = []
    for t in range(1, rounds + 1):
        one.grow(theta)
        two.grow(theta)
        got = one.greedy()
        seen = two.store.all().where(F.arrays_overlap("nodes", C.ids_column(got.ids))).count()
        best = min(got.covered / B.E1, prefix_bound(one, got))
        lo, hi = B.paired_lower(seen, theta, n, delta / (3 * rounds)), B.paired_upper(best, theta, n, delta / (3 * rounds))
        ok = lo / hi >= B.E1 - p.epsilon
        trace.append({"round": t, "guess": hi, "theta": 2 * theta, "covered": got.covered, "lb": lo, "accepted": ok, "tuples": 0})
        if ok or theta >= most:
            break
        theta = min(2 * theta, most)
    return Result(got, n * seen / theta, 2 * theta, lo, trace, one.seconds, one.store)


def prefix_bound(own: Collection, got: C.Greedy) -> float:
    """Upper bound on the best coverage: what the seeds cover plus the k largest marginals that are left after them, and the same before any."""
    k = own.p.k
    first = own.best_marginals(k)
    elements = C.ArrayElements(own.store.all())
    elements.taken = list(got.ids)
    left = elements.marginals().orderBy(F.desc("cover")).limit(k).agg(F.sum("cover")).first()[0] or 0
    return min(first, got.covered + left)


def targeted(weighted: DataFrame, nodes: DataFrame, node_weights: DataFrame, theta: int, params: ImParams) -> tuple[C.Greedy, float]:
    """Spread that counts each reached node by its weight: roots are drawn in proportion."""
    from ..operators.rrset import root_rows, sample

    if params.model == "lt" and "hi48" not in weighted.columns:
        weighted = weights.lt_intervals(weighted)
    roots = root_rows(nodes, 0, theta, params.seed, params.coin, params.shards, node_weights)
    rr = settle(sample(weighted, nodes, 0, theta, params.model, params.plan, params.seed, params.shards, params.generator, params.coin, roots_from=roots))
    got = C.ed_greedy(rr, params.k, params.greedy, params.block)
    return got, node_weights.agg(F.sum("weight")).first()[0] * got.covered / theta


def budgeted(rr: DataFrame, costs: DataFrame, budget: float) -> C.Greedy:
    return C.budgeted_greedy(rr.select(F.explode("nodes").alias("set_id"), F.col("rr").alias("elem_id")), costs, budget)


def minimize_seeds(rr: DataFrame, n: int, spread: float, most: int = 10_000, **options) -> C.Greedy:
    """Fewest greedy seeds whose estimated spread reaches the goal."""
    return C.ed_greedy(rr, most, target=math.ceil(spread * rr.count() / n), **options)


def profit(rr: DataFrame, n: int, cost_per_seed: float, most: int = 10_000, **options) -> C.Greedy:
    """Seeds as long as the estimated gain in spread is worth a seed's cost."""
    return C.ed_greedy(rr, most, min_gain=max(1, math.ceil(cost_per_seed * rr.count() / n)), **options)


def multi_objective(rr: DataFrame, groups: DataFrame, k: int, rounds: int = 8, rate: float = 2.0, scale: int = 1000) -> tuple[C.Greedy, dict]:
    """Seeds that serve several audiences: the worst-served one gets as much as can be. groups(node, goal) gives each root's audience.

    Multiplicative weights: each round is the weighted greedy on RR sets that count by their audience's weight over its number of
    RR sets; audiences that were served less weigh more in the next. The best round by the worst share is the answer, with the share
    of each audience's RR sets that it covers.
    """
    own = settle(rr.join(groups, rr.root == groups.node).select("nodes", "goal"))
    sizes = {r.goal: r.n for r in own.groupBy("goal").agg(F.count("*").alias("n")).collect()}
    weight, best, shares = {g: 1.0 for g in sizes}, C.Greedy(), {}
    for _ in range(rounds):
        total = sum(weight.values())
        worth = {g: max(1, round(scale * len(sizes) * weight[g] / total * max(sizes.values()) / sizes[g])) for g in sizes}
        rows = own.join(F.broadcast(rr.sparkSession.createDataFrame(list(worth.items()), own.select("goal").schema.add("w", "long"))), "goal")
        got = C.ed_greedy(rows.select("nodes", "w"), k)
        hit = F.arrays_overlap("nodes", C.ids_column(got.ids))
        share = {r.goal: r.c / sizes[r.goal] for r in own.groupBy("goal").agg(F.count_if(hit).alias("c")).collect()}
        if not shares or min(share.values()) > min(shares.values()):
            best, shares = got, share
        weight = {g: weight[g] * math.exp(-rate * share[g]) for g in sizes}
    return best, shares


def revenue(weighted: DataFrame, nodes: DataFrame, offers: list[tuple[float, float]], theta: int, gift: float = 1.0, most: int = 50, **options) -> list[dict]:
    """Seeds get the product free (it costs `gift`), everyone they reach buys at the price. offers: (price, share of contacts that
    still pass the product on at that price). For each offer the greedy goes on as long as a seed brings more than it costs;
    rows price, seeds, buyers, revenue, the best offer first."""
    n, out = nodes.count(), []
    for price, accept in offers:
        own = settle(weighted.withColumn("p48", F.floor(F.col("p48") * accept).cast("long")))
        rr = settle(rrset_sample(own, nodes, 0, theta, **options))
        # a seed brings price * (gain in spread - itself) and costs the gift
        got = C.ed_greedy(rr, most, min_gain=max(1, math.floor((1 + gift / price) * theta / n) + 1))
        buyers = n * got.covered / theta - len(got.steps)
        out.append({"price": price, "seeds": len(got.steps), "buyers": round(buyers, 6), "revenue": round(price * buyers - gift * len(got.steps), 6)})
    return sorted(out, key=lambda r: (-r["revenue"], r["price"]))


def monte_carlo_greedy(weighted: DataFrame, nodes: DataFrame, k: int, trials: int = 50, model: str = "ic", seed: int = 42, most: int = 40) -> list[tuple]:
    """Hill climbing on simulated spread; for tiny graphs. All candidates of a step are simulated in one cascade run: candidate
    c has the trials c * trials … c * trials + trials - 1, and all candidates share their coins."""
    ids = sorted(r.node for r in nodes.limit(most + 1).collect())
    if len(ids) > most:
        raise ValueError(f"more than {most} nodes")
    spark, chosen = nodes.sparkSession, []
    for _ in range(min(k, len(ids))):
        taken = [a for a, _ in chosen]
        rest = [x for x in ids if x not in taken]
        start = spark.createDataFrame([(c * trials + t, x) for c, own in enumerate(rest) for t in range(trials) for x in [*taken, own]], "trial long, node long")
        trace = diffusion.simulate(weighted, start, trials, model, seed, worlds=trials)
        mean = trace.groupBy(F.floor(F.col("trial") / trials).alias("c")).agg((F.count("*") / trials).alias("spread")).collect()
        best = max((r.spread, -rest[r.c]) for r in mean)
        chosen.append((-best[1], best[0]))
    return chosen


def degree_heuristic(edges: DataFrame, k: int) -> DataFrame:
    return edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("outdeg")).orderBy(F.desc("outdeg"), "node").limit(k)


def label_propagation(edges: DataFrame, nodes: DataFrame, rounds: int = 5) -> DataFrame:
    """node, community: each node takes its neighbours' commonest label, smallest at a tie."""
    both = settle(edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    labels = nodes.select("node", F.col("node").alias("community"))
    for _ in range(rounds):
        votes = both.join(labels.withColumnRenamed("node", "src"), "src").groupBy("dst", "community").agg(F.count("*").alias("n"))
        best = votes.groupBy("dst").agg(F.min_by("community", F.struct(-F.col("n"), F.col("community"))).alias("next"))
        labels = settle(labels.join(best, labels.node == best.dst, "left").select("node", F.coalesce("next", "community").alias("community")))
    return labels


def community_degree(edges: DataFrame, nodes: DataFrame, k: int, rounds: int = 5) -> DataFrame:
    """Seeds allotted to the largest communities in turn, each by its members' out-degree."""
    from pyspark.sql import Window

    labels = label_propagation(edges, nodes, rounds)
    deg = edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("outdeg"))
    size = labels.groupBy("community").agg(F.count("*").alias("size"))
    rows = labels.join(deg, "node").join(size, "community")
    turn = F.row_number().over(Window.partitionBy("community").orderBy(F.desc("outdeg"), "node"))
    return rows.withColumn("turn", turn).where(F.col("turn") <= k).withColumn("share", F.col("size") / F.col("turn")).orderBy(F.desc("share"), F.desc("outdeg"), "node").limit(k).select("node", "community", "outdeg", "turn")


def path_heuristic(weighted: DataFrame, k: int, length: int = 2, threshold: float = 0.001) -> DataFrame:
    """Influence of u as the sum over v of 1 - prod(1 - path product) over paths up to a length and down to a product."""
    step = weighted.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("p").alias("q")).where(F.col("q") >= threshold)
    paths = step.select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("q").alias("p"))
    every = paths
    for _ in range(length - 1):
        longer = paths.join(step, F.col("v") == F.col("a")).where("u <> b")
        paths = longer.select("u", F.col("b").alias("v"), (F.col("p") * F.col("q")).alias("p")).where(F.col("p") >= threshold)
        every = every.unionByName(paths)
    pair = every.groupBy("u", "v").agg((1 - F.exp(F.sum(F.log1p(-F.least("p", F.lit(1 - 1e-12)))))).alias("inf"))
    return pair.groupBy(F.col("u").alias("node")).agg(F.round(F.sum("inf"), 6).alias("influence")).orderBy(F.desc("influence"), "node").limit(k)
