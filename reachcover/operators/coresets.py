"""Set-distributed comparison schemes: each part holds all elements of its sets, picks a core-set, and the picks are merged."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import CONF
from ..functions.hashing import coin48
from ..session import settle
from .coverage import ArrayElements, DriverMarginals, Greedy, Patterns, check_gather, coded, coverage, read_look, row_greedy


def part_of(l: int, how: str = "mod", seed: int = 42):  # noqa: E741
    """Part of a set: id mod l, a seeded random part, or a stretch of the hashed line."""
    s = F.col("set_id").cast("long")
    if how == "mod":
        return F.pmod(s, F.lit(l)).cast("int")
    if how == "random":
        return (coin48("part", seed, s) % l).cast("int")
    return F.floor(F.pmod(s, F.lit(1 << 20)) * l / (1 << 20)).cast("int")


def partition_sets(member: DataFrame, l: int, how: str = "mod", seed: int = 42) -> DataFrame:  # noqa: E741
    """The layout that the set-distributed schemes need; it shuffles every incidence row."""
    return member.withColumn("part", part_of(l, how, seed)).repartition(l, "part")


PICKS = pa.schema([("part", pa.int32()), ("node", pa.int64()), ("gain", pa.int64()), ("step", pa.int32())])


def local_picks(rows: DataFrame, kappa: int) -> DataFrame:
    """part, node, gain, step of each part's own greedy; rows(part, set_id, elem_id)."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(b["set_id"].to_numpy(), b["e"].to_numpy()) for b in batches]
        elems = coded(np.concatenate([x[1] for x in parts]))[1]
        ids, sets = coded(np.concatenate([x[0] for x in parts]))
        del parts
        got = row_greedy(sets, elems, kappa)
        yield pa.RecordBatch.from_pydict({"part": [key[0].as_py()] * len(got), "node": [int(ids[n]) for n, _ in got], "gain": [g for _, g in got], "step": list(range(1, len(got) + 1))}, schema=PICKS)

    ready = rows.select("part", F.col("set_id").cast("long").alias("set_id"), F.xxhash64("elem_id").alias("e"))
    return ready.groupBy("part").applyInArrow(run, "part int, node long, gain long, step int")


def _greedy_of(pairs: list[tuple]) -> Greedy:
    out = Greedy()
    for node, gain in pairs:
        out.steps.append((len(out.steps) + 1, int(node), int(gain), out.covered + int(gain)))
    return out


def merge(member: DataFrame, picks: list[int], k: int) -> Greedy:
    """Greedy over the union of the core-sets, at one place as the scheme wants it."""
    own = member.where(F.col("set_id").isin([int(p) for p in picks])).select("set_id", F.xxhash64("elem_id").alias("e"))
    check_gather(own)
    rows = own.toArrow().to_pandas()
    ids, sets = coded(rows["set_id"].to_numpy())
    return _greedy_of([(ids[n], g) for n, g in row_greedy(sets, coded(rows["e"].to_numpy())[1], k)])


def two_round(member: DataFrame, k: int, l: int, kappa: int | None = None, how: str = "mod", keep_best_local: bool = False, seed: int = 42, pad: bool = False) -> Greedy:  # noqa: E741
    """Core-sets of kappa (k unless given) sets a part, then greedy on their union; optionally the best part's answer if it is better."""
    picks = local_picks(partition_sets(member, l, how, seed), kappa or k).collect()
    best = merge(member, sorted({r.node for r in picks}), k)
    if keep_best_local:
        for part in sorted({r.part for r in picks}):
            own = _greedy_of([(r.node, r.gain) for r in sorted((r for r in picks if r.part == part), key=lambda r: r.step)][:k])
            if own.covered > best.covered:
                best = own
    if pad:
        for r in sorted({x.node for x in picks} - set(best.ids))[: k - len(best.steps)]:
            best.steps.append((len(best.steps) + 1, r, 0, best.covered))
    return best


def random_two_round(member: DataFrame, k: int, l: int, seed: int = 42) -> Greedy:  # noqa: E741
    return two_round(member, k, l, how="random", keep_best_local=True, seed=seed)


def large_coreset(member: DataFrame, k: int, l: int, factor: int = 4, seed: int = 42) -> Greedy:  # noqa: E741
    """Core-sets of factor * k on random parts. The merge is plain greedy, so the constant of the literature is not claimed."""
    return two_round(member, k, l, kappa=factor * k, how="random", keep_best_local=True, seed=seed)


def threshold_scaling(member: DataFrame, k: int, epsilon: float = 0.1, block: int = 2048) -> Greedy:
    """Thresholds fall geometrically from the best singleton's coverage; any set whose exact marginal reaches the threshold is
    accepted. Marginals are upper bounds between rounds, so a threshold that no marginal reaches is passed over without a job."""
    elements, done, fresh = ArrayElements.of_member(member), Greedy(), []
    check_gather(frame := settle(elements.marginals()), CONF.driver_nodes)
    state = DriverMarginals(frame.toArrow().to_pandas())
    tau = first = float(state.cover.max(initial=0))
    size = block
    while len(done.steps) < k and tau >= max(epsilon * first / max(1, k), 1e-9):
        at = np.flatnonzero(state.cover >= tau)
        if not len(at) and not fresh:
            tau *= 1 - epsilon
            continue
        at = at[~np.isin(state.node[at], fresh)][:size]  # ids in order
        drops, patterns, sent, over = read_look(elements.look(state.node[at].tolist(), fresh, len(state.node)))
        if fresh:
            state.subtract(*drops)
            done.rounds[-1]["tuples"] = len(drops[0])
            fresh = []
        if over and size > 8:
            size = max(8, size // 2)
            continue
        got = _threshold_accept(state.node[at].tolist(), patterns, tau, k - len(done.steps))
        for node, gain in got:
            done.steps.append((len(done.steps) + 1, node, gain, done.covered + gain))
        if got:
            done.rounds.append({"round": len(done.rounds) + 1, "accepted": len(got), "tuples": 0, "sent": sent})
            fresh = [g[0] for g in got]
        elements.shed()
    elements.close()
    return done


def _threshold_accept(block: list[int], patterns: Patterns, tau: float, room: int) -> list[tuple]:
    """In id order, each set whose marginal given those before it is at least tau."""
    row = np.repeat(np.arange(len(patterns.n)), np.diff(patterns.ptr))
    alive, out = np.ones(len(patterns.n), bool), []
    for place, node in enumerate(block):
        hit = row[patterns.cols == place]
        hit = hit[alive[hit]]
        gain = int(patterns.n[hit].sum())
        if gain >= tau and len(out) < room:
            out.append((node, gain))
            alive[hit] = False
    return out


def multi_round_pool(member: DataFrame, k: int, l: int, epsilon: float = 0.25, seed: int = 42) -> Greedy:  # noqa: E741
    """1/epsilon rounds: each part sees a fresh random share of the sets with the common pool, and adds its picks to the pool."""
    pool: set[int] = set()
    best = Greedy()
    for r in range(math.ceil(1 / epsilon)):
        rows = member.withColumn("part", part_of(l, "random", seed + r))
        if pool:
            everywhere = member.where(F.col("set_id").isin(sorted(pool))).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(l - 1))))
            rows = rows.unionByName(everywhere).distinct()
        picks = local_picks(rows, k).collect()
        for part in {x.part for x in picks}:
            own = _greedy_of([(x.node, x.gain) for x in sorted((x for x in picks if x.part == part), key=lambda x: x.step)])
            best = own if own.covered > best.covered else best
        pool |= {x.node for x in picks}
    merged = merge(member, sorted(pool), k)
    return merged if merged.covered >= best.covered else best


def ratio(member: DataFrame, ours: Greedy, theirs: Greedy) -> float:
    a = coverage(member, ours.ids) if ours.ids else 0
    return (coverage(member, theirs.ids) if theirs.ids else 0) / a if a else 1.0


__all__ = ["large_coreset", "local_picks", "merge", "multi_round_pool", "part_of", "partition_sets", "random_two_round", "ratio", "threshold_scaling", "two_round"]
