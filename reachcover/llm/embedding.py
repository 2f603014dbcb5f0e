"""Embedding near-dedup on a robust-pruned flat graph.

Vectors of one label are dealt over overlapping cluster shards (home: the nearest centroid; also every centroid whose
cosine is within OVERLAP of it). Each shard builds a neighbour graph with robust pruning, a vector's lists from its shards are
united, and each vector is searched in its home shard: a greedy walk from the shard's medoid, then the range around
the vector is expanded along the edges for as long as it yields vectors near the threshold. Every hit is verified in
double precision. A shard above MAX_SHARD is split at random; its queries then visit all its parts, so memory stays bounded and
nothing is dropped. Equal vectors are one class with a weight.

Only the number of a vector's links and the links that join two components leave a task, never all pairs of a group.

Vectors that are null, zero or hold null or non-finite components, and vectors without a label, link with nothing.
Vectors of different lengths never link. Rows with the same id count as one vector, the smallest by label, length and bytes.
An empty table gives an empty result.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .textmap import keep, map_rows

COSINE = 0.98
#: Rows of the sample that centroids are fitted on, in all; rows a shard should have and may have; centroids in all.
SAMPLE, TARGET, MAX_SHARD, MAX_CENTROIDS = 20_000, 1200, 3000, 4096
OVERLAP = 0.16
#: Graph: candidates a vector, distant candidates, edges kept, and the pruning factor.
NEAR, FAR, DEGREE, ALPHA = 48, 16, 24, 1.2
#: Search: width of the walk, and how far below the threshold vectors are still expanded.
WIDTH, SLACK = 8, 0.03


def clean(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """vec_id, label, dim, x (unit vector as float64 bytes) of the vectors that can link."""
    v = F.col(vector_col).cast("array<double>")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("string").alias("label"), v.alias("v")).where("vec_id is not null and label is not null and v is not null and size(v) > 0")
    rows = rows.where(~F.exists("v", lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf"))) & F.exists("v", lambda e: e != 0))

    def make():
        def work(ids, labels, vs):
            out = []
            for v in vs:
                a = np.asarray(v, np.float64)
                a = a / np.abs(a).max()
                out.append((a / np.sqrt(a @ a)).tobytes())
            return {"vec_id": ids, "label": labels, "dim": [len(v) for v in vs], "x": out}

        return work

    return map_rows(rows, make, "vec_id long, label string, dim int, x binary", whole=True)


def one_each(vectors: DataFrame) -> DataFrame:
    """One vector an id, the smallest by label, length and bytes, whatever the partitions."""
    return vectors.groupBy("vec_id").agg(F.min(F.struct("label", "dim", "x")).alias("v")).select("vec_id", "v.*")


def matrix(column) -> np.ndarray:
    return np.frombuffer(b"".join(column), np.float64).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


def kmeans(x: np.ndarray, k: int, rounds: int = 8, seed: int = 5) -> np.ndarray:
    c = x[np.random.default_rng(seed).permutation(len(x))[:k]]
    for _ in range(rounds):
        own = (x @ c.T).argmax(1)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        norm = np.linalg.norm(sums, axis=1, keepdims=True)
        c = np.where(norm > 0, sums / np.maximum(norm, 1e-300), c)
    return c


def centroids(reps: DataFrame) -> dict[tuple[str, int], np.ndarray]:
    """Unit centroids of the groups (label, dim) that need more than one shard, fitted on a bounded sample."""
    picked = reps.orderBy(F.xxhash64(F.lit("centroids"), "vec_id"), "vec_id").limit(SAMPLE).collect()
    total = reps.count()
    groups: dict = {}
    for r in picked:
        groups.setdefault((r.label, r.dim), []).append(r.x)
    out = {}
    for key, xs in groups.items():
        k = min(math.ceil(len(xs) / max(1, len(picked)) * total / TARGET), len(xs) // 8, max(1, MAX_CENTROIDS * len(xs) // len(picked)))
        if k > 1:
            out[key] = kmeans(matrix(xs), k)
    return out


def shard(reps: DataFrame) -> DataFrame:
    """label, dim, shard, home, vec_id, weight, x: each vector once for its home and once for each shard it overlaps."""
    shared = reps.sparkSession.sparkContext.broadcast(centroids(reps))

    def make():
        cents = shared.value

        def work(ids, weights, labels, dims, xs):
            out = {k: [] for k in ("label", "dim", "shard", "home", "vec_id", "weight", "x")}
            for row in zip(ids, weights, labels, dims, xs):
                i, w, label, dim, x = row
                c = cents.get((label, dim))
                if c is None:
                    near, home = [0], 0
                else:
                    s = c @ np.frombuffer(x, np.float64)
                    home = int(s.argmax())
                    near = np.flatnonzero(s >= s[home] - OVERLAP).tolist()
                for n in near:
                    for k, v in zip(out, (label, dim, n, n == home, i, w, x)):
                        out[k].append(v)
            return out

        return work

    return map_rows(reps.select("vec_id", "weight", "label", "dim", "x"), make, "label string, dim int, shard int, home boolean, vec_id long, weight long, x binary", whole=True)


def robust_prune(x: np.ndarray, alpha: float = ALPHA, degree: int = DEGREE, seed: int = 3) -> list[np.ndarray]:
    """Neighbour lists: nearest first, a candidate goes when a kept neighbour is alpha times closer to it than the vector is."""
    n = len(x)
    if n <= 1:
        return [np.zeros(0, np.int64)] * n
    x32, g = x.astype(np.float32), np.random.default_rng(seed)
    near = min(NEAR, n - 1)
    lists: list[np.ndarray] = []
    for lo in range(0, n, 256):
        rows = np.arange(lo, min(lo + 256, n))
        sims = x32[rows] @ x32.T
        sims[np.arange(len(rows)), rows] = -9
        top = np.argpartition(-sims, near - 1, axis=1)[:, :near]
        cand = np.concatenate([top, g.integers(0, n, (len(rows), FAR))], 1)
        cs = np.take_along_axis(sims, cand, 1)
        order = np.argsort(-cs, axis=1, kind="stable")
        cand, cs = np.take_along_axis(cand, order, 1), np.take_along_axis(cs, order, 1)
        dist = np.sqrt(np.maximum(0, 2 - 2 * cs))
        vec = x32[cand]
        alive = cs > -2
        picks = np.full((len(rows), degree), -1)
        for step in range(degree):
            first = alive.argmax(1)
            ok = alive[np.arange(len(rows)), first]
            if not ok.any():
                break
            picks[ok, step] = cand[ok, first[ok]]
            chosen = vec[np.arange(len(rows)), first]
            between = np.sqrt(np.maximum(0, 2 - 2 * np.einsum("rcd,rd->rc", vec, chosen)))
            alive &= ~((alpha * between <= dist) & ok[:, None])
            alive[np.arange(len(rows)), first] = False
        lists.extend(p[p >= 0] for p in picks)
    back: list[list[int]] = [[] for _ in range(n)]
    for i, ns in enumerate(lists):
        for j in ns:
            back[j].append(i)
    return [np.unique(np.concatenate([a, np.array(b[:degree], np.int64)])) for a, b in zip(lists, back)]


def build(pdf: pd.DataFrame) -> pd.DataFrame:
    ids = pdf["vec_id"].to_numpy()
    lists = robust_prune(matrix(pdf["x"].tolist()))
    return pd.DataFrame({"label": pdf["label"], "dim": pdf["dim"], "vec_id": ids, "edges": [ids[n].tolist() for n in lists]})


class Walk:
    """Range search over one shard part."""

    def __init__(self, x: np.ndarray, edges: list[np.ndarray]):
        self.x, self.edges = x, edges
        self.medoid = int((x @ x.mean(0)).argmax())

    def around(self, q: np.ndarray, own: int | None, cosine: float) -> np.ndarray:
        """Indices with cosine >= the threshold that the walk and the expansion reach."""
        x, edges = self.x, self.edges
        sims = {}

        def look(at: np.ndarray) -> None:
            sims.update(zip(at.tolist(), (x[at] @ q).tolist()))

        look(np.array([self.medoid] if own is None else [self.medoid, own]))
        open_ = set(sims)
        done: set[int] = set()
        while open_:  # the best WIDTH so far that are not expanded yet
            best = sorted(sims, key=sims.get, reverse=True)[:WIDTH] if len(sims) > WIDTH else list(sims)
            todo = next((i for i in best if i not in done), None)
            if todo is None:
                break
            done.add(todo)
            fresh = [j for j in edges[todo].tolist() if j not in sims]
            if fresh:
                look(np.array(fresh))
        seen = np.zeros(len(x), bool)
        seen[list(sims)] = True
        at = np.fromiter(sims, np.int64, len(sims))
        s = np.fromiter(sims.values(), np.float64, len(sims))
        hits, front = [at[s >= cosine]], at[s >= cosine - SLACK]
        while len(front):
            nxt = np.unique(np.concatenate([edges[i] for i in front.tolist()]))
            nxt = nxt[~seen[nxt]]
            seen[nxt] = True
            s = x[nxt] @ q
            hits.append(nxt[s >= cosine])
            front = nxt[s >= cosine - SLACK]
        return np.concatenate(hits)


def search(cosine: float):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        base, asks = pdf[~pdf["asks"]], pdf[pdf["asks"]]
        ids, weight = base["vec_id"].to_numpy(), base["weight"].to_numpy()
        place = {v: k for k, v in enumerate(ids.tolist())}
        edges = [np.array([place[j] for j in e if j in place], np.int64) for e in base["edges"]]
        out = {"vec_id": [], "links": [], "other": []}
        if not len(base) or not len(asks):
            return pd.DataFrame(out)
        walk, parent = Walk(matrix(base["x"].tolist()), edges), {}

        def root(v):
            while parent.setdefault(v, v) != v:
                parent[v] = parent[parent[v]]
                v = parent[v]
            return v

        for v, q in zip(asks["vec_id"].tolist(), matrix(asks["x"].tolist())):
            own = place.get(v)
            hit = walk.around(q, own, cosine)
            hit = hit[hit != own] if own is not None else hit
            out["vec_id"].append(v)
            out["links"].append(int(weight[hit].sum()))
            out["other"].append(None)
            for j in ids[hit].tolist():
                a, b = root(v), root(j)
                if a != b:
                    parent[max(a, b)] = min(a, b)
                    out["vec_id"].append(v)
                    out["links"].append(None)
                    out["other"].append(j)
        return pd.DataFrame({k: pd.array(v, dtype="Int64") for k, v in out.items()})

    return run


def link(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """vec_id, n_links, component_id, kept, one row per input row."""
    good = keep(one_each(clean(vectors, id_col, vector_col, label_col)).withColumn("sha", F.sha2("x", 256)))
    reps = keep(good.groupBy("label", "dim", "sha").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("weight"), F.first("x").alias("x")))
    rows = keep(shard(reps))
    place = ["label", "dim", "shard"]
    parts = rows.groupBy(*place).agg(F.ceil(F.count("*") / F.lit(MAX_SHARD)).cast("int").alias("parts"))
    rows = rows.join(parts, place).withColumn("part", F.pmod(F.xxhash64(F.lit("part"), "vec_id"), F.col("parts")).cast("int"))
    lists = rows.select(*place, "part", "vec_id", "x").groupBy(*place, "part").applyInPandas(build, "label string, dim int, vec_id long, edges array<long>")
    graph = keep(lists.groupBy("label", "dim", "vec_id").agg(F.array_distinct(F.flatten(F.collect_list("edges"))).alias("edges")))
    no_edges = F.lit(None).cast("array<long>")
    turns = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    base = rows.join(graph, ["label", "dim", "vec_id"]).select(*place, F.col("part").alias("base_part"), turns.alias("ask_part"), "vec_id", "weight", "x", "edges", F.lit(False).alias("asks"))
    asks = rows.where("home").select(*place, turns.alias("base_part"), F.col("part").alias("ask_part"), "vec_id", "weight", "x", no_edges.alias("edges"), F.lit(True).alias("asks"))
    found = keep(base.unionByName(asks).groupBy(*place, "base_part", "ask_part").applyInPandas(search(cosine), "vec_id long, links long, other long"))
    links = found.where("links is not null").groupBy("vec_id").agg(F.sum("links").alias("links"))
    comp = components(found.where("other is not null").select(F.col("vec_id").alias("a"), F.col("other").alias("b")))
    of_rep = reps.select("label", "dim", "sha", F.col("vec_id").alias("rep"), "weight").join(links.withColumnRenamed("vec_id", "rep"), "rep", "left").join(comp.withColumnRenamed("node", "rep"), "rep", "left")
    of_vec = good.select("vec_id", "label", "dim", "sha").join(of_rep, ["label", "dim", "sha"]).select(F.col("vec_id").alias("__id"), (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("__links"), F.coalesce("component", "rep").alias("__component"))
    ids = vectors.select(F.col(id_col).cast("long").alias("vec_id"))
    out = ids.join(of_vec, ids.vec_id == of_vec["__id"], "left").select("vec_id", F.coalesce("__links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("__component", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("vec_id") == F.col("component_id"))


def audit_recall(vectors: DataFrame, found: DataFrame, cosine: float = COSINE, every: int = 20, rows_per_block: int = 4000, **names) -> float:
    """Share of the true links of every `every`-th id that n_links holds, by brute force in blocks against all rows."""
    good = one_each(clean(vectors, **names))
    blocks = max(1, -(-vectors.count() // rows_per_block))
    block = lambda tag: F.pmod(F.xxhash64(F.lit(tag), "vec_id"), F.lit(blocks)).cast("int")
    base = good.select("label", "dim", block("base").alias("b"), "vec_id", "x", F.lit(False).alias("asks"))
    asks = good.where(F.col("vec_id") % every == 0).select("label", "dim", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("b"), "vec_id", "x", F.lit(True).alias("asks"))

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        q, b = pdf[pdf["asks"]], pdf[~pdf["asks"]]
        if not len(q) or not len(b):
            return pd.DataFrame({"vec_id": [], "n": []})
        hit = (matrix(q["x"].tolist()) @ matrix(b["x"].tolist()).T >= cosine) & (q["vec_id"].to_numpy()[:, None] != b["vec_id"].to_numpy())
        return pd.DataFrame({"vec_id": q["vec_id"].to_numpy(), "n": hit.sum(1)})

    true = base.unionByName(asks).groupBy("label", "dim", "b").applyInPandas(count, "vec_id long, n long").groupBy("vec_id").agg(F.sum("n").alias("n"))
    r = true.join(found, "vec_id").agg(F.sum(F.least("n", "n_links")).alias("got"), F.sum("n").alias("all")).first()
    return 1.0 if not r["all"] else r["got"] / r["all"]
