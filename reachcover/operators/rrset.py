"""Reverse-reachable sets as rows (rr, root, nodes sorted, width); width is the number of edges into the set.

Plan `local` sends a compressed graph to every task and walks blocks of RR sets level by level in numpy, without a shuffle.
Plan `relational` keeps the graph partitioned by head and moves the frontier only. Coins depend on (seed, rr, edge), so both
plans and any sharding give the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import CONF
from ..functions.hashing import coin48, coins, root_index, roots, xx64
from ..session import settle
from .weights import TriggerModel, model_of

SCHEMA = "rr long, root long, nodes array<long>, width long, touched long"
#: RR sets that a task walks at once under plan `local`.
BLOCK = 4096
#: Cells (RR sets of a block x nodes) that a task marks in a map of one byte each; beyond, visited nodes are kept in a hash table.
MAP_CELLS = 1 << 26


def block_size(n: int) -> int:
    return min(BLOCK, MAP_CELLS // max(1, n)) if 256 * n <= MAP_CELLS else BLOCK


#: Bytes that an edge of the compressed graph takes at least; with a probability of its own it takes 8 more.
EDGE_BYTES = 4
#: Edges that one task packs, about.
PACK_EDGES = 1_000_000


@dataclass
class Csr:
    """In-edges by head: tails src[ptr[v]:ptr[v+1]] in order, as places in `nodes`, the ids in order. `p` holds the thresholds of the
    edges, or with `by_head` one for all in-edges of a head."""

    nodes: np.ndarray
    ptr: np.ndarray
    src: np.ndarray
    p: np.ndarray
    by_head: bool = False

    @property
    def n(self) -> int:
        return len(self.nodes)

    @property
    def p48(self) -> np.ndarray:
        return np.repeat(self.p, np.diff(self.ptr)) if self.by_head else self.p

    @property
    def hi48(self) -> np.ndarray:
        """Upper ends of the edges' intervals on their head's line, kept on the graph object."""
        if not hasattr(self, "_hi48"):
            total = np.cumsum(self.p48)
            self._hi48 = total - np.repeat(np.concatenate([[0], total])[self.ptr[:-1]], np.diff(self.ptr))
        return self._hi48

    def threshold(self, edge: np.ndarray, head: np.ndarray) -> np.ndarray:
        return self.p[head if self.by_head else edge]


class TooLarge(ValueError):
    """The compressed graph is over the broadcast limit."""


def packed(weighted: DataFrame, ids: np.ndarray, edges: int) -> DataFrame:
    """The graph as one row of bytes for each range of heads, in order: heads and tails as places in `ids`, edges a head, thresholds."""
    spark = weighted.sparkSession
    places = spark.sparkContext.broadcast(ids)

    def run(batches):
        parts = [[c.to_numpy() for c in b.columns] for b in batches]
        if not parts:
            return
        src, dst, p = (np.concatenate([x[i] for x in parts]) for i in range(3))
        del parts
        head, first, count = np.unique(dst, return_index=True, return_counts=True)
        by_head = bool((p == np.repeat(p[first], count)).all())
        cell = lambda x, kind: pa.array([np.ascontiguousarray(x, kind).tobytes()], pa.binary())
        head, src = np.searchsorted(places.value, head), np.searchsorted(places.value, src)
        yield pa.RecordBatch.from_arrays([cell(head, np.int32), cell(count, np.int64), cell(src, np.int32), cell(p[first] if by_head else p, np.int64), pa.array([by_head])], names=["head", "n", "src", "p", "by_head"])

    rows = weighted.select(*[F.col(c).cast("long") for c in ("src", "dst", "p48")])
    rows = rows.repartitionByRange(-(-edges // PACK_EDGES) or 1, "dst").sortWithinPartitions("dst", "src")
    return settle(rows.mapInArrow(run, "head binary, n binary, src binary, p binary, by_head boolean"))


def to_csr(weighted: DataFrame, nodes: DataFrame, limit: int | None = None, edges: int | None = None) -> Csr:
    """The compressed graph, packed by the executors and put together here range by range, after checking its size against the
    broadcast limit. What the driver holds is the result and one range."""
    limit = CONF.broadcast_limit if limit is None else limit
    m = weighted.count() if edges is None else edges
    refuse = lambda size: TooLarge(f"{m} edges need {size} bytes, over the limit of {limit} for a broadcast graph; use plan='relational'")
    if EDGE_BYTES * m > limit:
        raise refuse(EDGE_BYTES * m)
    ids = np.sort(nodes.select(F.col("node").cast("long").alias("node")).toArrow()["node"].to_numpy())
    rows = packed(weighted, ids, m)
    by_head, size = rows.agg(F.coalesce(F.bool_and("by_head"), F.lit(True)), F.coalesce(F.sum(F.octet_length("src") + F.octet_length("p")), F.lit(0))).first()
    size = size if by_head else (EDGE_BYTES + 8) * m
    if size > limit:
        raise refuse(size)
    ptr, src = np.zeros(len(ids) + 1, np.int64), np.empty(m, np.int32)
    p, at = np.zeros(len(ids) if by_head else m, np.int64), 0
    for r in rows.toLocalIterator():
        head, n, tails, own = (np.frombuffer(r[c], kind) for c, kind in (("head", np.int32), ("n", np.int64), ("src", np.int32), ("p", np.int64)))
        ptr[head + 1] = n
        src[at : at + len(tails)] = tails
        if by_head:
            p[head] = own
        else:
            p[at : at + len(tails)] = np.repeat(own, n) if r["by_head"] else own
        at += len(tails)
    return Csr(ids, np.cumsum(ptr), src, p, by_head)


def shared_csr(weighted: DataFrame, nodes: DataFrame, edges: int | None = None):
    """A broadcast of the compressed graph, None if it is over the limit and the graph has to stay partitioned."""
    try:
        return nodes.sparkSession.sparkContext.broadcast(to_csr(weighted, nodes, edges=edges))
    except TooLarge:
        return None


def spread_out(starts: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows with `sizes` items each that start at `starts`: the row of each item and the item's place."""
    row = np.repeat(np.arange(len(sizes)), sizes)
    first = np.cumsum(sizes) - sizes
    return row, np.repeat(starts - first, sizes) + np.arange(int(sizes.sum()))


def live_ic(g: Csr, rr: np.ndarray, v: np.ndarray, seed: int, backend: str) -> tuple[np.ndarray, np.ndarray, int]:
    row, at = spread_out(g.ptr[v], g.ptr[v + 1] - g.ptr[v])
    c = coins("ic", seed, rr[row], g.nodes[g.src[at]], g.nodes[v[row]], backend=backend)
    ok = c < g.threshold(at, v[row])
    return row[ok], at[ok], len(at)


def live_lt(g: Csr, rr: np.ndarray, v: np.ndarray, seed: int, backend: str) -> tuple[np.ndarray, np.ndarray, int]:
    """At most one in-edge: the first whose upper end lies above the coin, by division where a head's edges weigh the same, else by
    bisection over all rows at once."""
    c = coins("lt", seed, rr, g.nodes[v], backend=backend)
    if g.by_head:
        place = c // np.maximum(g.p[v], 1)
        ok = (g.p[v] > 0) & (place < g.ptr[v + 1] - g.ptr[v])
        return np.flatnonzero(ok), (g.ptr[v] + place)[ok], len(v)
    lo, hi = g.ptr[v].copy(), g.ptr[v + 1].copy()
    end = hi.copy()
    while (lo < hi).any():
        open_ = lo < hi
        mid = (lo + hi) // 2
        right = open_ & (g.hi48[np.minimum(mid, len(g.hi48) - 1)] <= c)
        lo = np.where(right, mid + 1, lo)
        hi = np.where(open_ & ~right, mid, hi)
    ok = lo < end
    return np.flatnonzero(ok), lo[ok], len(v)


def jumps(rr: np.ndarray, node: np.ndarray, number: np.ndarray, size: np.ndarray, bound: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Candidates among the `size` edges of each group: (group, place, cut), a geometric jump from one to the next.

    No edge of a group is likelier than its bound (in 2^-48); a candidate is live if its p48 is over `cut`, a uniform draw
    below the bound. Draws are functions of (seed, rr, head, class, step), so every plan makes the same ones.
    """
    uniform = lambda row, step: (xx64(6, seed, rr[row], node[row], number[row], step) >> np.uint64(11)).astype(np.float64) / 2**53
    with np.errstate(divide="ignore"):
        scale = np.log1p(-bound / 2.0**48)  # -inf at a bound of one: every edge is a candidate
    pos, row, step = np.zeros(len(rr), np.int64), np.flatnonzero(size > 0), 0
    out = [(row[:0], pos[:0], scale[:0])]
    while len(row):
        jump = np.floor(np.log1p(-uniform(row, 2 * step)) / scale[row])
        at = pos[row] + np.minimum(jump, 1 << 40).astype(np.int64)
        ok = at < size[row]
        row, at = row[ok], at[ok]
        out.append((row, at, uniform(row, 2 * step + 1) * bound[row]))
        pos[row] = at + 1
        row = row[pos[row] < size[row]]
        step += 1
    return tuple(np.concatenate(x) for x in zip(*out))


def live_subset(g: Csr, rr: np.ndarray, v: np.ndarray, seed: int, backend: str) -> tuple[np.ndarray, np.ndarray, int]:
    """The cascade model without a coin for every edge.

    A head's in-edges are grouped by how many powers of two they lie below its likeliest one, so with equal probabilities a
    head has one group. All groups of a front jump at once; the work is one step a candidate instead of one an edge.
    """
    q = subset_groups(g)
    row, group = spread_out(q.first[v], q.first[v + 1] - q.first[v])
    at_group, place, cut = jumps(rr[row], g.nodes[v[row]], q.number[group], q.size[group], q.bound[group], seed)
    at = q.edge[q.start[group[at_group]] + place]
    ok = cut < g.threshold(at, v[row[at_group]])
    return row[at_group[ok]], at[ok], len(at)


@dataclass
class Groups:
    """Edges by head and class: group first[v] … first[v + 1] - 1 of head v holds edge[start : start + size]."""

    first: np.ndarray
    start: np.ndarray
    size: np.ndarray
    number: np.ndarray
    bound: np.ndarray
    edge: np.ndarray


def subset_groups(g: Csr) -> Groups:
    """Groups of the graph, kept on the graph object."""
    if not hasattr(g, "_groups") and g.by_head:
        size = np.diff(g.ptr)
        head = np.flatnonzero((size > 0) & (g.p > 0))
        g._groups = Groups(np.searchsorted(head, np.arange(g.n + 1)), g.ptr[head], size[head], np.zeros(len(head), np.int64), g.p[head].astype(np.float64), np.arange(len(g.src), dtype=np.int32))
    if not hasattr(g, "_groups"):
        own = np.flatnonzero(g.p48 > 0)
        dst = np.repeat(np.arange(g.n), np.diff(g.ptr))[own]
        bits = np.frexp(g.p48[own].astype(np.float64))[1].astype(np.int64)
        most = np.zeros(g.n, np.int64)
        np.maximum.at(most, dst, bits)
        number = most[dst] - bits
        order = np.lexsort((number, dst))
        key = (dst * 64 + number)[order]
        kinds, start, size = np.unique(key, return_index=True, return_counts=True)
        edge = own[order]
        bound = np.maximum.reduceat(g.p48[edge], start) if len(edge) else np.zeros(0, np.int64)
        g._groups = Groups(np.searchsorted(kinds // 64, np.arange(g.n + 1)), start, size, kinds % 64, bound.astype(np.float64), edge)
    return g._groups


LIVE = {("ic", "bfs"): live_ic, ("lt", "bfs"): live_lt, ("ic", "subset"): live_subset}


class Visited:
    """Keys from 0 in an open-addressing table, at most half full. A level costs what it brings, whatever came before it, so a long walk
    takes time by its length and not by the square of that."""

    def __init__(self, keys: np.ndarray):
        self.bits, self.count = 10, 0
        self.table = np.full(1 << self.bits, -1, np.int64)
        self.add(keys)

    def add(self, keys: np.ndarray) -> np.ndarray:
        """Those of the keys, each given once, that were not in it; they are from then on."""
        if 2 * (self.count + len(keys)) > len(self.table):
            old = self.keys()
            self.bits = int(2 * (self.count + len(keys))).bit_length()
            self.table = np.full(1 << self.bits, -1, np.int64)
            self._put(old)
        new = self._put(keys)
        self.count += len(new)
        return new

    def _put(self, keys: np.ndarray) -> np.ndarray:
        mask = len(self.table) - 1
        slot = (keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).astype(np.int64)
        new, left, key = np.zeros(len(keys), bool), np.arange(len(keys)), keys
        while len(left):
            free = self.table[slot] < 0
            self.table[slot[free]] = key[free]  # of keys that meet in a place one gets it
            own = self.table[slot] == key
            new[left[free & own]] = True
            left, key, slot = left[~own], key[~own], (slot[~own] + 1) & mask
        return keys[new]

    def keys(self) -> np.ndarray:
        return np.sort(self.table[self.table >= 0])


def walk(g: Csr, rr: np.ndarray, root: np.ndarray, live, seed: int, backend: str) -> dict:
    """All levels for a block of RR sets; root holds node indices."""
    n = max(1, g.n)
    block = np.arange(len(rr))
    front = block * n + root
    touched = np.zeros(len(rr), np.int64)
    marks = np.zeros(len(rr) * n, bool) if len(rr) * n <= MAP_CELLS else None
    visited = Visited(front) if marks is None else None
    if marks is not None:
        marks[front] = True
    while len(front):
        b, v = np.divmod(front, n)
        row, at, _ = live(g, rr[b], v, seed, backend)
        if live is live_subset:
            np.add.at(touched, b[row], 1)
        else:
            np.add.at(touched, b, 1 if live is live_lt else g.ptr[v + 1] - g.ptr[v])
        fresh = np.unique(b[row] * n + g.src[at])
        if marks is not None:
            front = fresh[~marks[fresh]]
            marks[front] = True
        else:
            front = visited.add(fresh)
    seen = np.flatnonzero(marks) if visited is None else visited.keys()
    b, v = np.divmod(seen, n)
    sizes = np.bincount(b, minlength=len(rr))
    width = np.bincount(b, weights=g.ptr[v + 1] - g.ptr[v], minlength=len(rr)).astype(np.int64)
    offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
    return {"rr": rr, "root": g.nodes[root], "nodes": pa.ListArray.from_arrays(pa.array(offsets), pa.array(g.nodes[v])), "width": width, "touched": touched}


def choose_plan(edges: int, limit: int | None = None) -> str:
    return "local" if EDGE_BYTES * edges <= (CONF.broadcast_limit if limit is None else limit) else "relational"


def sample(weighted: DataFrame, nodes: DataFrame, lo: int, hi: int, model: str | TriggerModel = "ic", plan: str = "auto", seed: int = 42, shards: int | None = None, generator: str = "bfs", coin: str = "md5", csr=None, roots_from: DataFrame | None = None) -> DataFrame:
    """RR sets lo … hi-1. `weighted` has p48 and for the threshold model lo48, hi48. `csr`: a broadcast Csr to use again.
    `model`: a name or a TriggerModel of one's own; without a walk in numpy that one runs under the relational plan."""
    spark = nodes.sparkSession
    kind = model_of(model)
    walked = LIVE.get((kind.name, generator), kind.walk)
    graph = csr
    if graph is None and walked and plan == "auto":
        graph = shared_csr(weighted, nodes)
    if not walked or (graph is None and plan != "local"):
        return sample_relational(weighted, nodes, lo, hi, model, seed, coin, shards, roots_from, generator=generator)
    graph = graph or spark.sparkContext.broadcast(to_csr(weighted, nodes))
    live = walked
    drawn = roots_from is None
    ids = spark.range(lo, hi, 1, shards or spark.sparkContext.defaultParallelism).toDF("rr") if drawn else roots_from

    def run(batches):
        g = graph.value
        size = block_size(g.n)
        for batch in batches:
            rr = batch.column(0).to_numpy()
            for k in range(0, len(rr), size):
                own = rr[k : k + size]
                start = roots(seed, own, g.n, coin) if drawn else np.searchsorted(g.nodes, batch.column(1).to_numpy()[k : k + size])
                got = walk(g, own, start, live, seed, coin)
                yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, pa.int64()) for x in got.values()], names=list(got))

    return ids.mapInArrow(run, SCHEMA)


def root_rows(nodes: DataFrame, lo: int, hi: int, seed: int = 42, coin: str = "md5", shards: int | None = None, weights: DataFrame | None = None) -> DataFrame:
    """(rr, root). With weights(node, weight long), roots are drawn in proportion by a range join on running totals."""
    spark = nodes.sparkSession
    from ..sources.tables import densify

    ids = spark.range(lo, hi, 1, shards or spark.sparkContext.defaultParallelism).toDF("rr")
    if weights is None:
        dense, _ = densify(spark.createDataFrame([], "src long, dst long"), nodes)
        n = dense.count()
        return ids.withColumn("idx", root_index(seed, F.col("rr"), n, coin)).join(dense, "idx").select("rr", F.col("node").alias("root"))
    from ..sources.tables import numbered

    line = numbered(weights.where("weight > 0"), ["node"], "weight")
    n, total = line.agg(F.count("*"), F.sum("weight")).first()
    # as many buckets as nodes: all nodes together lie in two a node at most, and a bucket gets few draws
    size = max(1, -(-(total or 0) // max(1, n)))
    line = line.select("node", F.col("upto").alias("hi"), (F.col("upto") - F.col("weight")).alias("lo"))
    line = line.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") / size), F.floor((F.col("hi") - 1) / size))))
    drawn = ids.withColumn("u", root_index(seed, F.col("rr"), total or 1, coin)).withColumn("bucket", F.floor(F.col("u") / size))
    return drawn.join(line, "bucket").where("lo <= u and u < hi").select("rr", F.col("node").alias("root"))


def sample_relational(weighted: DataFrame, nodes: DataFrame, lo: int, hi: int, model: str | TriggerModel = "ic", seed: int = 42, coin: str = "md5", shards: int | None = None, roots_from: DataFrame | None = None, hops: int = 2, generator: str = "bfs") -> DataFrame:
    """Level by level: frontier joined with in-edges, coins, distinct, visited removed; `hops` levels between checkpoints.

    With generator `subset` the frontier is joined with its heads' groups, jumps to candidate places, and meets only the
    edges at those. Neither join is followed by an aggregate on its own key, so Spark can split a hub's edges.
    """
    start = settle((roots_from if roots_from is not None else root_rows(nodes, lo, hi, seed, coin, shards)).select("rr", F.col("root").alias("node")))
    kind = model_of(model)
    live = kind.live(F.col("rr"), seed, coin)
    graph = weighted.select("src", "dst", "p48", *[c for c in kind.columns if c in weighted.columns])
    if generator == "subset":
        step = subset_hop(graph, seed)
    else:
        step = lambda front: front.join(graph, front.node == graph.dst).where(live).select("rr", F.col("src").alias("node"))
    seen = front = start
    while True:
        for _ in range(hops):
            front = step(front).distinct().join(seen, ["rr", "node"], "left_anti")
            seen_next = seen.unionByName(front)
            front, seen = front, seen_next
        front = settle(front)
        seen = settle(seen.distinct())
        if front.isEmpty():
            break
    deg = graph.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))
    rows = seen.join(deg, "node", "left").groupBy("rr").agg(F.array_sort(F.collect_set("node")).alias("nodes"), F.sum(F.coalesce("indeg", F.lit(0))).alias("width"))
    return rows.join(start.withColumnRenamed("node", "root"), "rr").select("rr", "root", "nodes", "width", F.col("width").alias("touched"))


def subset_hop(graph: DataFrame, seed: int):
    """One level of the subset generator on a partitioned graph: front(rr, node) -> (rr, node)."""
    from ..sources.tables import numbered

    live = graph.where("p48 > 0").withColumn("bits", F.length(F.bin("p48")))
    live = live.join(live.groupBy("dst").agg(F.max("bits").alias("most")), "dst").select("src", "dst", "p48", (F.col("most") - F.col("bits")).cast("long").alias("number"))
    live = numbered(live, ["dst", "number", "src"])
    groups = settle(live.groupBy("dst", "number").agg(F.min("idx").alias("first"), F.count("*").alias("size"), F.max("p48").cast("double").alias("bound")))

    def run(batches):
        for b in batches:
            rr, node, number, first, size, bound = (c.to_numpy() for c in b.columns)
            row, place, cut = jumps(rr, node, number, size, bound, seed)
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (rr[row], first[row] + place, cut)], names=["rr", "idx", "cut"])

    def step(front: DataFrame) -> DataFrame:
        at = front.join(groups, front.node == groups.dst).select("rr", "node", "number", "first", "size", "bound").mapInArrow(run, "rr long, idx long, cut double")
        return at.join(live.select("idx", F.col("src").alias("node"), "p48"), "idx").where("cut < p48").select("rr", "node")

    return step


def to_rows(rr: DataFrame) -> DataFrame:
    return rr.select("rr", F.explode("nodes").alias("node"))


def to_arrays(rows: DataFrame) -> DataFrame:
    return rows.groupBy("rr").agg(F.array_sort(F.collect_set("node")).alias("nodes"))


def members(rr: DataFrame) -> DataFrame:
    """The hypergraph view: node = set, RR set = element."""
    return rr.select(F.explode("nodes").alias("set_id"), F.col("rr").alias("elem_id"))


def widths(rr: DataFrame, edges: DataFrame) -> DataFrame:
    """rr, size, width from the rows alone, for RR sets that come without their width."""
    deg = edges.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("indeg"))
    return to_rows(rr).join(deg, "node", "left").groupBy("rr").agg(F.count("*").alias("size"), F.sum(F.coalesce("indeg", F.lit(0))).alias("width"))


def estimate_spread(rr: DataFrame, seeds: list[int], n: int) -> DataFrame:
    """n * covered share, and half the width of its 95 % interval."""
    hit = F.arrays_overlap("nodes", F.array(*[F.lit(int(s)).cast("long") for s in seeds]))
    row = rr.agg(F.count("*").alias("theta"), F.count_if(hit).alias("covered"))
    share = F.col("covered") / F.col("theta")
    return row.select("theta", "covered", (n * share).alias("spread"), (1.96 * n * F.sqrt(share * (1 - share) / F.col("theta"))).alias("half_width"))


class RRStore:
    """RR sets by growing id ranges: extending draws the new ids only. Kept as checkpointed batches or as a Parquet folder."""

    def __init__(self, spark: SparkSession, weighted: DataFrame, nodes: DataFrame, path: str | None = None, **options):
        self.spark, self.weighted, self.nodes, self.path, self.options = spark, weighted, nodes, path, options
        self.have, self.batches = 0, []
        plan = options.get("plan", "auto")
        self.csr = shared_csr(weighted, nodes) if plan == "auto" else spark.sparkContext.broadcast(to_csr(weighted, nodes)) if plan == "local" else None
        self.options["plan"] = "local" if self.csr is not None else "relational"

    def extend(self, want: int) -> DataFrame | None:
        """Draw ids have … want-1; gives the new rows, None if there are none."""
        if want <= self.have:
            return None
        new = sample(self.weighted, self.nodes, self.have, want, csr=self.csr, **self.options)
        if self.path:
            where = f"{self.path}/batch={len(self.batches):05d}"
            new.write.mode("overwrite").parquet(where)
            new = self.spark.read.parquet(where)
        else:
            new = settle(new)
        self.batches.append(new)
        self.have = want
        return new

    def all(self) -> DataFrame:
        out = self.batches[0]
        for b in self.batches[1:]:
            out = out.unionByName(b)
        shards = self.options.get("shards") or self.spark.sparkContext.defaultParallelism
        return out if len(self.batches) == 1 else out.coalesce(shards)
