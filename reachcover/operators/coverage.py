"""Greedy maximum coverage over elements that stay where they are.

Input is an incidence table member(set_id, elem_id), unique rows, or an array table rr(rr, nodes). The state is the marginal
coverage of every set, the accepted sets and the elements not covered yet. Ties go to the smallest set id, so every
strategy and plan returns the same sets.

`step` accepts one set a round: find the best, ship the decrements of the sets that share its newly covered elements. `block`
takes the best B sets, counts how the uncovered elements fall on them, and accepts sets as long as the best exact
marginal in the block beats the first set outside (marginals only shrink, so that bound holds). One job a round ships the sparse
decrements of the last sets and the patterns of the next block. Same result, fewer rounds.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import CONF
from ..session import settle
from ..sources.tables import SEED_SCHEMA


@dataclass
class Greedy:
    """Result of a run: seeds in order, and a trace of rounds: accepted sets, decrement tuples after summing up, and by shard the tuples
    of the look that the round was decided by (its patterns and the decrements of the round before)."""

    steps: list[tuple] = field(default_factory=list)
    rounds: list[dict] = field(default_factory=list)

    @property
    def ids(self) -> list[int]:
        return [s[1] for s in self.steps]

    @property
    def covered(self) -> int:
        return self.steps[-1][3] if self.steps else 0

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(pd.DataFrame(self.steps, columns=["step", "node", "gain", "covered"]), SEED_SCHEMA) if self.steps else spark.createDataFrame([], SEED_SCHEMA)


def coverage(member: DataFrame, ids: list[int]) -> int:
    return member.where(F.col("set_id").isin([int(i) for i in ids])).agg(F.count_distinct("elem_id")).first()[0]


def marginals(member: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """node, cover: shard counts are the partial aggregates, the master's sums the final ones. weights(elem_id, weight)."""
    if weights is not None:
        return member.join(weights, "elem_id").groupBy(F.col("set_id").alias("node")).agg(F.sum("weight").alias("cover"))
    return member.groupBy(F.col("set_id").alias("node")).agg(F.count("*").alias("cover"))


def merge_marginals(old: DataFrame, new: DataFrame) -> DataFrame:
    """Kept counts plus the counts of new elements only."""
    return old.unionByName(new).groupBy("node").agg(F.sum("cover").alias("cover"))


@dataclass
class Patterns:
    """How uncovered elements fall on a block: pattern i holds the places cols[ptr[i]:ptr[i + 1]] of the block and weighs n[i]."""

    ptr: np.ndarray
    cols: np.ndarray
    n: np.ndarray

    @classmethod
    def of_lists(cls, lists: list[list[int]], n: list[int]) -> Patterns:
        return cls(np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int64), np.array([c for x in lists for c in x], np.int64), np.array(n, np.int64))

    @classmethod
    def of_arrow(cls, lists: pa.ListArray, n: pa.Array) -> Patterns:
        ptr = lists.offsets.to_numpy().astype(np.int64)
        return cls(ptr - ptr[0], lists.values.to_numpy()[ptr[0] : ptr[-1]].astype(np.int64), n.to_numpy())


#: What a look at the elements gives: decrements (node, n), patterns (places in the block, n), and for each shard, in n, the tuples it sent.
DROP, PATTERN, SENT, OVERFLOW = 0, 1, 2, 3
LOOK_SCHEMA = "kind int, node long, pattern array<int>, n long"


class RowElements:
    """Incidence rows. Nothing here holds an element's or a set's full list, so hubs on either side do no harm."""

    def __init__(self, member: DataFrame, weights: DataFrame | None = None):
        one = F.lit(1).cast("long")
        self.rows = member.select("set_id", "elem_id", one.alias("w")) if weights is None else member.join(weights.select("elem_id", F.col("weight").alias("w")), "elem_id").select("set_id", "elem_id", "w")
        self.age = 0

    def marginals(self) -> DataFrame:
        return self.rows.groupBy(F.col("set_id").cast("long").alias("node")).agg(F.sum("w").alias("cover"))

    def patterns(self, block: list[int]) -> DataFrame:
        """pattern (places of the block whose sets hold an element) and the elements' weight; a list is at most the block."""
        place = F.array_position(ids_column(block), F.col("set_id").cast("long")).cast("int") - 1
        own = self.rows.where(F.col("set_id").isin(block)).select("elem_id", place.alias("place"), "w")
        return own.groupBy("elem_id").agg(F.array_sort(F.collect_set("place")).alias("pattern"), F.max("w").alias("w")).groupBy("pattern").agg(F.sum("w").alias("n"))

    def take(self, ids: list[int]) -> DataFrame:
        """Cover by these sets: gives node, drop of every set that shares a newly covered element."""
        new = settle(self.rows.where(F.col("set_id").isin(ids)).select("elem_id").distinct())
        drops = self.rows.join(new, "elem_id").groupBy(F.col("set_id").cast("long").alias("node")).agg(F.sum("w").alias("drop"))
        self.rows = self.rows.join(new, "elem_id", "left_anti")
        self.age += 1
        if self.age % 4 == 0:  # lineage, and what is covered is not read again
            self.rows = settle(self.rows)
        return drops

    def look(self, block: list[int], fresh: list[int], sets: int | None = None) -> DataFrame:
        rows = self.take(fresh).select(F.lit(DROP).alias("kind"), "node", F.lit(None).cast("array<int>").alias("pattern"), F.col("drop").alias("n")) if fresh else None
        seen = self.patterns(block).limit(most_patterns() + 1).select(F.lit(PATTERN).alias("kind"), F.lit(None).cast("long").alias("node"), "pattern", "n")
        return seen if rows is None else rows.unionByName(seen)

    def shed(self) -> None:
        """take() does it."""

    def close(self) -> None:
        """Nothing is held."""


def as_arrays(member: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """member(set_id, elem_id) as one row an element: nodes (the sets that hold it) and, with weights, w."""
    rows = RowElements(member, weights).rows
    lists = rows.groupBy("elem_id").agg(F.collect_list(F.col("set_id").cast("long")).alias("nodes"), F.max("w").alias("w"))
    return lists.select("nodes", "w") if weights is not None else lists.select("nodes")


def most_patterns() -> int:
    """Patterns that the driver reads in a round; the 255 of eight sets always."""
    return max(255, 4 * CONF.max_patterns)


def ids_column(ids: list[int]):
    return F.array(*[F.lit(int(i)).cast("long") for i in ids])


def summed(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different keys with the sum of their n."""
    own, at = np.unique(keys, return_inverse=True)
    out = np.zeros(len(own), np.int64)
    np.add.at(out, at, n)
    return own, out


class Shard:
    """One task's tally: decrements by node, patterns as packed bits. What it holds is compacted as it grows."""

    def __init__(self, block: list[int], old: list[int], fresh: list[int], most: int):
        ids = np.array([*block, *old, *fresh], np.int64)
        order = np.argsort(ids)
        self.ids, self.width, self.most = ids[order], len(block), most
        self.code = np.concatenate([np.arange(len(block)), np.full(len(old), -2), np.full(len(fresh), -1)]).astype(np.int64)[order]
        self.drops, self.seen, self.loose = [], [], 0

    def add(self, nodes: pa.ListArray, weight: np.ndarray | None) -> None:
        ptr = nodes.offsets.to_numpy().astype(np.int64)
        values = nodes.values.to_numpy()[ptr[0] : ptr[-1]]
        count = np.diff(ptr)
        w = np.ones(len(count), np.int64) if weight is None else weight
        row = np.repeat(np.arange(len(count)), count)
        at = np.minimum(np.searchsorted(self.ids, values), max(0, len(self.ids) - 1))
        hit = np.flatnonzero(self.ids[at] == values) if len(self.ids) else np.zeros(0, np.int64)
        code, own = self.code[at[hit]] if len(hit) else hit, row[hit]
        state = np.zeros(len(count), np.int8)
        state[own[code == -1]] = 1
        state[own[code == -2]] = 2
        gone = (state == 1)[row]
        if gone.any():
            self.drops.append(summed(values[gone], w[row[gone]]))
        inside = (code >= 0) & (state[own] == 0)
        if inside.any():
            rows, place = np.unique(own[inside], return_inverse=True)
            bits = np.zeros((len(rows), self.width), bool)
            bits[place, code[inside]] = True
            self.seen.append(self.group(np.packbits(bits, axis=1), w[rows]))
        self.loose += 1
        if self.loose % 64 == 0:
            self.compact()

    @staticmethod
    def group(bits: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        kinds = np.ascontiguousarray(bits).view(np.dtype((np.void, bits.shape[1]))).ravel()
        own, first, at = np.unique(kinds, return_index=True, return_inverse=True)
        out = np.zeros(len(own), np.int64)
        np.add.at(out, at, n)
        return bits[first], out

    def compact(self) -> None:
        if len(self.drops) > 1:
            self.drops = [summed(np.concatenate([d[0] for d in self.drops]), np.concatenate([d[1] for d in self.drops]))]
        if len(self.seen) > 1:
            self.seen = [self.group(np.concatenate([d[0] for d in self.seen]), np.concatenate([d[1] for d in self.seen]))]

    def result(self, shard: int) -> pa.RecordBatch:
        self.compact()
        node, drop = self.drops[0] if self.drops else (np.zeros(0, np.int64),) * 2
        bits, n = self.seen[0] if self.seen else (np.zeros((0, 1), np.uint8), np.zeros(0, np.int64))
        over = len(n) > self.most
        bits, n = (bits[:0], n[:0]) if over else (bits, n)
        row, col = np.nonzero(np.unpackbits(bits, axis=1))
        tail = np.array([SENT] + [OVERFLOW] * over, np.int64)
        kind = np.concatenate([np.full(len(node), DROP), np.full(len(n), PATTERN), tail])
        ptr = np.concatenate([np.zeros(len(node)), np.searchsorted(row, np.arange(len(n))), np.full(2 + over, len(row))]).astype(np.int32)
        blank = np.concatenate([np.ones(len(node), bool), np.zeros(len(n), bool), np.ones(1 + over, bool)])
        lists = pa.ListArray.from_arrays(pa.array(ptr), pa.array(col.astype(np.int32)), mask=pa.array(blank))
        nodes = np.concatenate([node, np.zeros(len(n), np.int64), np.full(len(tail), shard)])
        sent = np.concatenate([drop, n, np.full(len(tail), len(node) + len(n))])
        return pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(nodes, mask=kind == PATTERN), lists, pa.array(sent)], names=["kind", "node", "pattern", "n"])


class ArrayElements:
    """One row an element with the sets that hold it (RR sets). Covered is a predicate over the accepted sets, so a task that is
    run again gives the same rows; each shard looks at its elements once a round, in numpy."""

    #: Rounds after which covered elements are dropped.
    SHED = 16

    def __init__(self, rr: DataFrame):
        self.rows, self.taken, self.age = rr.select("nodes", *(["w"] if "w" in rr.columns else [])), [], 0
        self.cached: DataFrame | None = None
        self.shards = 1

    @classmethod
    def of_member(cls, member: DataFrame, weights: DataFrame | None = None) -> ArrayElements | RowElements:
        """Incidence rows grouped by element, if no element's list is too long for one row."""
        rows = RowElements(member, weights)
        most = rows.rows.groupBy("elem_id").agg(F.count("*").alias("c")).agg(F.max("c")).first()[0] or 0
        return rows if most > CONF.list_limit else cls(settle(as_arrays(member, weights)))

    def marginals(self) -> DataFrame:
        left = self.rows if not self.taken else self.rows.where(~F.arrays_overlap("nodes", ids_column(self.taken)))
        return left.select(F.explode("nodes").alias("node"), *(["w"] if "w" in self.rows.columns else [])).groupBy("node").agg((F.sum("w") if "w" in self.rows.columns else F.count("*")).alias("cover"))

    def look(self, block: list[int], fresh: list[int], sets: int | None = None) -> DataFrame:
        """Decrements of `fresh` and patterns of `block`, in one job; `fresh` counts as taken from then on.

        `sets`: how many sets there are, if the driver holds them. It then sums up what the shards send, as far as that is
        bounded by CONF.driver_nodes tuples; else the tuples are summed up before they leave the executors.
        """
        if self.cached is None:
            self.cached = self.rows.persist()
            self.shards = max(1, self.cached.rdd.getNumPartitions()) if sets is not None else 1
        old, weighted = list(self.taken), "w" in self.rows.columns
        most = max(256, 4 * CONF.max_patterns // max(self.shards, self.rows.sparkSession.sparkContext.defaultParallelism))

        def run(batches):
            from pyspark import TaskContext

            shard = Shard(block, old, fresh, most)
            for b in batches:
                shard.add(b.column(0), b.column(1).to_numpy() if weighted else None)
            yield shard.result(TaskContext.get().partitionId())

        got = self.cached.mapInArrow(run, LOOK_SCHEMA)
        if sets is None or sets * self.shards > CONF.driver_nodes:
            got = got.groupBy("kind", "node", "pattern").agg(F.sum("n").alias("n"))
        self.taken = [*self.taken, *fresh]
        self.age += bool(fresh)
        return got

    def shed(self) -> None:
        if self.age >= self.SHED:
            self.rows, self.taken, self.age = settle(self.rows.where(~F.arrays_overlap("nodes", ids_column(self.taken)))), [], 0
            self.close()

    def close(self) -> None:
        if self.cached is not None:
            self.cached.unpersist()
            self.cached = None


class DriverMarginals:
    """Marginals in numpy, 16 bytes a set."""

    def __init__(self, frame: pd.DataFrame):
        frame = frame.sort_values("node")
        self.node, self.cover = frame["node"].to_numpy(), frame["cover"].to_numpy().copy()

    def top(self, size: int) -> list[tuple]:
        k = min(size, len(self.cover))
        if not k:
            return []
        cut = np.partition(self.cover, len(self.cover) - k)[len(self.cover) - k]
        at = np.flatnonzero(self.cover >= cut)
        at = at[np.lexsort((self.node[at], -self.cover[at]))][:k]
        return [(self.node[i].item(), self.cover[i].item()) for i in at]

    def subtract(self, node: np.ndarray, drop: np.ndarray) -> None:
        if len(self.node):
            at = np.minimum(np.searchsorted(self.node, node), len(self.node) - 1)
            own = self.node[at] == node
            self.cover[at[own]] -= drop[own]


class TableMarginals:
    """Marginals as a table, for more sets than the driver may hold."""

    def __init__(self, frame: DataFrame):
        self.frame = settle(frame)

    def top(self, size: int) -> list[tuple]:
        return [(r.node, r.cover) for r in self.frame.where("cover > 0").orderBy(F.desc("cover"), "node").limit(size).collect()]

    def subtract(self, drops: DataFrame) -> None:
        self.frame = settle(self.frame.join(drops, "node", "left").select("node", (F.col("cover") - F.coalesce("n", F.lit(0))).alias("cover")))


class LazyBuckets:
    """Sets filed by their last known coverage; a stale entry moves down only when the scan meets it. One machine's greedy."""

    def __init__(self, cover: dict):
        self.cover, self.buckets = cover, {}
        for node in sorted(cover):
            self.buckets.setdefault(cover[node], []).append(node)
        self.level, self.moves = max(cover.values(), default=0), 0

    def next(self):
        """Best set with an up-to-date entry (smallest id of the highest bucket), None if all are 0."""
        while self.level > 0:
            own = self.buckets.get(self.level, [])
            own.sort()
            while own:
                node = own.pop(0)
                now = self.cover[node]
                if now == self.level:
                    return node
                self.buckets.setdefault(now, []).append(node)
                self.moves += 1
            self.level -= 1
        return None


def accept(block: list[tuple], outside: tuple | None, patterns: Patterns, room: int, stop: Callable[[int, int], bool], covered: int) -> tuple[list[tuple], bool]:
    """Sets of the block to accept, in order, with exact gains: (id, gain); and whether nothing more is wanted at all."""
    row = np.repeat(np.arange(len(patterns.n)), np.diff(patterns.ptr))
    by_set = np.argsort(patterns.cols, kind="stable")
    first = np.searchsorted(patterns.cols[by_set], np.arange(len(block) + 1))
    gain, alive, out = np.zeros(len(block), np.int64), np.ones(len(patterns.n), bool), []
    np.add.at(gain, patterns.cols, patterns.n[row])
    order = np.argsort([b[0] for b in block])
    while len(out) < room:
        best = order[np.argmax(gain[order])]
        g, node = int(gain[best]), block[best][0]
        if outside is not None and (g < outside[1] or (g == outside[1] and node > outside[0])):
            return out, outside[1] <= 0 or stop(outside[1], covered)
        if g <= 0 or stop(g, covered):
            return out, True
        out.append((node, g))
        covered += g
        hit = row[by_set[first[best] : first[best + 1]]]
        hit = hit[alive[hit]]
        alive[hit] = False
        size = patterns.ptr[hit + 1] - patterns.ptr[hit]
        own = np.repeat(patterns.ptr[hit] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))
        np.subtract.at(gain, patterns.cols[own], np.repeat(patterns.n[hit], size))
    return out, False


def ed_greedy(data: DataFrame, k: int, strategy: str = "block", block: int = 2048, start: DataFrame | pd.DataFrame | None = None, pad: bool = False, min_gain: int = 1, target: int | None = None, weights: DataFrame | None = None, candidates: DataFrame | None = None, driver_nodes: int | None = None, layout: str = "auto") -> Greedy:
    """Element-distributed greedy. `data`: member(set_id, elem_id) or rr(nodes). With layout "rows" incidence rows stay as they are,
    as postings of build_postings() are read: a look at a block takes the stretches of its sets only. `start`: marginals already known. Stops at k sets,
    below min_gain, or once `target` elements are covered; `candidates(node)` limits the choice.

    A round is one job. It brings the decrements of the sets accepted last and the patterns of the next block, which is taken by
    the marginals before those decrements: they can only fall, so once they are subtracted the best set outside the block is known.
    """
    if "nodes" in data.columns:
        elements = ArrayElements(data)
    else:
        elements = RowElements(data, weights) if layout == "rows" else ArrayElements.of_member(data, weights)
    frame = start if start is not None else elements.marginals()
    on_driver = True
    if isinstance(frame, DataFrame):
        if candidates is not None:
            frame = frame.join(candidates, "node", "left_semi")
        limit = CONF.driver_nodes if driver_nodes is None else driver_nodes
        few = frame.limit(limit + 1).toArrow().to_pandas()
        on_driver = len(few) <= limit
        state = DriverMarginals(few) if on_driver else TableMarginals(frame)
    else:
        state = DriverMarginals(frame)
    done, size, fresh = Greedy(), 1 if strategy == "step" else block, []
    stop = lambda gain, covered: gain < min_gain or (target is not None and covered >= target)
    while len(done.steps) < k:
        top = [t for t in state.top(size + len(fresh)) if t[1] > 0 and t[0] not in fresh][:size]
        if not top or (not fresh and stop(top[0][1], done.covered)):
            break
        rows = elements.look([t[0] for t in top], fresh, len(state.node) if on_driver else None)
        drops, patterns, sent, over = read_look(rows, on_driver)
        if fresh:
            state.subtract(*drops)
            done.rounds[-1]["tuples"] = len(drops[0]) if on_driver else drops[0].count()
        fresh = []
        if over and size > 8:
            size = max(8, size // 2)
            continue
        own = {t[0] for t in top}
        outside = next((t for t in state.top(len(top) + 1) if t[0] not in own), None)
        got, ended = accept(top, outside, patterns, k - len(done.steps), stop, done.covered)
        for node, gain in got:
            done.steps.append((len(done.steps) + 1, node, gain, done.covered + gain))
        if got:
            done.rounds.append({"round": len(done.rounds) + 1, "accepted": len(got), "tuples": 0, "sent": sent})
        fresh = [g[0] for g in got]
        if ended:
            break
        elements.shed()
    elements.close()
    if pad and len(done.steps) < k:
        have = set(done.ids)
        ids = (data.select(F.explode("nodes").alias("node")) if "nodes" in data.columns else data.select(F.col("set_id").alias("node"))).distinct().orderBy("node").limit(k + len(have)).collect()
        for r in ids:
            if len(done.steps) < k and r.node not in have:
                done.steps.append((len(done.steps) + 1, r.node, 0, done.covered))
    return done


def read_look(rows: DataFrame, on_driver: bool = True) -> tuple[tuple, Patterns, dict[int, int], bool]:
    """Decrements (numpy, or a table where the driver may not hold them), patterns, tuples sent by shard, and whether a shard had too many patterns."""
    rows = rows if on_driver else settle(rows)
    t = (rows if on_driver else rows.where(F.col("kind") != DROP)).toArrow().combine_chunks()
    of = lambda kind: t.filter(pc.equal(t["kind"], kind))
    sent, seen = of(SENT), of(PATTERN)
    drop = of(DROP)
    drops = summed(drop["node"].to_numpy(), drop["n"].to_numpy()) if on_driver else (rows.where(F.col("kind") == DROP).select("node", "n"),)
    lists = seen["pattern"].combine_chunks()
    lists = lists if isinstance(lists, pa.ListArray) else pa.array([], pa.list_(pa.int32()))
    patterns = Patterns.of_arrow(lists, seen["n"].combine_chunks()) if seen.num_rows else Patterns.of_lists([], [])
    return drops, patterns, dict(zip(sent["node"].to_pylist(), sent["n"].to_pylist())), of(OVERFLOW).num_rows > 0 or seen.num_rows > most_patterns()


def budgeted_greedy(member: DataFrame, costs: DataFrame, budget: float, weights: DataFrame | None = None) -> Greedy:
    """Best gain per cost among the sets that still fit; costs(node, cost). The better of that and the best single set is returned."""
    elements, done, left = RowElements(member, weights), Greedy(), budget
    frame = settle(elements.marginals().join(costs, "node"))
    single = frame.where(F.col("cost") <= budget).orderBy(F.desc("cover"), "node").limit(1).collect()
    while True:
        best = frame.where((F.col("cover") > 0) & (F.col("cost") <= left)).orderBy(F.desc(F.col("cover") / F.col("cost")), "node").limit(1).collect()
        if not best:
            break
        b = best[0]
        done.steps.append((len(done.steps) + 1, b.node, int(b.cover), done.covered + int(b.cover)))
        left -= b.cost
        frame = settle(frame.join(elements.take([b.node]), "node", "left").select("node", (F.col("cover") - F.coalesce("drop", F.lit(0))).alias("cover"), "cost"))
    if single and single[0].cover > done.covered:
        return Greedy([(1, single[0].node, int(single[0].cover), int(single[0].cover))])
    return done


def local_greedy(sets: dict[int, np.ndarray | list], k: int, tau: float = 0) -> list[tuple]:
    """One machine's greedy on set -> elements with lazily updated buckets: (id, gain) in order."""
    holders: dict = {}
    for s, es in sets.items():
        for e in es:
            holders.setdefault(e, []).append(s)
    cover = {s: len(es) for s, es in sets.items()}
    scan, covered, out = LazyBuckets(cover), set(), []
    while len(out) < k:
        node = scan.next()
        if node is None or cover[node] < tau:
            break
        out.append((node, cover[node]))
        for e in sets[node]:
            if e not in covered:
                covered.add(e)
                for s in holders[e]:
                    cover[s] -= 1
    return out


def coded(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different values in order, and the place of each row's value among them, in 4 bytes."""
    own, place = np.unique(x, return_inverse=True)
    return own, place.astype(np.int32)


def row_greedy(sets: np.ndarray, elems: np.ndarray, k: int, tau: float = 0) -> list[tuple]:
    """local_greedy on incidence rows, unique, without Python objects for them: some 40 bytes a row, with exact marginals after each pick.
    `sets`, `elems`: places by coded()."""
    n = int(sets.max(initial=-1)) + 1
    cover, out = np.bincount(sets, minlength=n), []
    ends = np.concatenate([[0], np.cumsum(cover)])
    elem_of = elems[np.argsort(sets, kind="stable")]
    until = np.concatenate([[0], np.cumsum(np.bincount(elems))])
    set_of = sets[np.argsort(elems, kind="stable")]
    covered = np.zeros(len(until) - 1, bool)
    while len(out) < k and n:
        best = int(np.argmax(cover))  # the first one, so ties go to the smallest id
        gain = int(cover[best])
        if gain <= 0 or gain < tau:
            break
        out.append((best, gain))
        fresh = elem_of[ends[best] : ends[best + 1]]
        fresh = fresh[~covered[fresh]]
        covered[fresh] = True
        size = until[fresh + 1] - until[fresh]
        cover -= np.bincount(set_of[np.repeat(until[fresh] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))], minlength=n)
    return out


def _as_member(data: DataFrame) -> DataFrame:
    return data.select(F.explode("nodes").alias("set_id"), F.col("rr").alias("elem_id")) if "nodes" in data.columns else data


def check_gather(rows: DataFrame, limit: int | None = None) -> int:
    """Number of rows that are about to go to one place, if the limit allows it."""
    limit, n = CONF.gather_limit if limit is None else limit, rows.count()
    if n > limit:
        raise ValueError(f"{n} rows are over the gather limit of {limit}")
    return n


def seq_greedy(data: DataFrame, k: int, limit: int | None = None) -> Greedy:
    """The centralised baseline: every row in one task."""
    check_gather(_as_member(data), limit)
    ids = _as_member(data).select(F.col("set_id").cast("long").alias("set_id"), F.xxhash64("elem_id").alias("e"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        got = local_greedy({s: g.to_numpy() for s, g in pdf.groupby("set_id")["e"]}, k)
        return pd.DataFrame(got, columns=["node", "gain"])

    rows = ids.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(run, "node long, gain long").collect()
    out = Greedy()
    for r in rows:
        out.steps.append((len(out.steps) + 1, r.node, r.gain, out.covered + r.gain))
    return out


def gather_greedy(data: DataFrame, k: int, limit: int | None = None) -> tuple[Greedy, int]:
    """The gather-all baseline: ship every sample to the driver; gives the result and the bytes that moved."""
    m = _as_member(data)
    rows = check_gather(m, limit)
    pdf = m.toArrow().to_pandas()
    got, out = local_greedy({s: g.to_numpy() for s, g in pdf.groupby("set_id")["elem_id"]}, k), Greedy()
    for node, gain in got:
        out.steps.append((len(out.steps) + 1, int(node), int(gain), out.covered + int(gain)))
    return out, 16 * rows


def exact_max(member: DataFrame, k: int, most: int = 24) -> tuple[tuple, int]:
    """Best k sets by trying all combinations, for tests."""
    pdf = member.toPandas()
    sets = {s: set(g) for s, g in pdf.groupby("set_id")["elem_id"]}
    if len(sets) > most:
        raise ValueError(f"more than {most} sets")
    return min(((c, len(set().union(*[sets[s] for s in c]))) for c in combinations(sorted(sets), min(k, len(sets)))), key=lambda x: (-x[1], x[0]))


def build_postings(member: DataFrame, shards: int, path: str | None = None) -> DataFrame:
    """Per-shard inverted index: rows dealt by element, sorted by set inside a shard, so a set's rows are one stretch of each file."""
    rows = member.withColumn("shard", F.pmod(F.xxhash64("elem_id"), F.lit(shards)).cast("int")).repartition(shards, "shard").sortWithinPartitions("shard", "set_id")
    if path is None:
        return rows
    rows.write.mode("overwrite").option("parquet.bloom.filter.enabled#set_id", "true").partitionBy("shard").parquet(path)
    return member.sparkSession.read.parquet(path)


def decrements(member: DataFrame, old: list[int], new: list[int], shards: int = 1) -> DataFrame:
    """shard, node, drop: what each shard would report for accepting `new` after `old`."""
    elem = F.pmod(F.xxhash64("elem_id"), F.lit(shards)).cast("int").alias("shard")
    done = member.where(F.col("set_id").isin(old)).select("elem_id").distinct()
    fresh = member.where(F.col("set_id").isin(new)).select("elem_id").distinct().join(done, "elem_id", "left_anti")
    return member.join(fresh, "elem_id").select(elem, F.col("set_id").alias("node")).groupBy("shard", "node").agg(F.count("*").alias("drop"))
