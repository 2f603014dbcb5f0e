"""Graph and coverage instances over the given tables. Each builder gives distinct (src, dst) without loops."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import table


def normalize(edges: DataFrame, symmetrize: bool = False) -> DataFrame:
    e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src is not null and dst is not null and src <> dst")
    if symmetrize:
        e = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return e.distinct()


def adoption_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Who bought a part just before whom: purchases of a part in time order, customer to next customer. A part that is twice in
    an order gives a loop, which goes."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    buys = items.join(orders, items.l_orderkey == orders.o_orderkey).select("l_partkey", "o_custkey", "o_orderdate", "o_orderkey")
    w = Window.partitionBy("l_partkey").orderBy("o_orderdate", "o_orderkey", "o_custkey")
    return normalize(buys.select(F.lag("o_custkey").over(w).alias("src"), F.col("o_custkey").alias("dst")))


def event_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User to the next user of the same event type. A type's events are one sequence, so it is cut into days that
    are chained by each day's last user, and no task holds a type."""
    e = table(spark, sf_dir, "events").select("event_type", "user_id", "ts", "event_id").withColumn("day", F.to_date("ts"))
    order = [F.col("ts"), F.col("event_id")]
    inside = Window.partitionBy("event_type", "day").orderBy(*order)
    rows = e.select("event_type", "day", F.col("user_id").alias("dst"), F.lag("user_id").over(inside).alias("src"), F.row_number().over(inside).alias("k"))
    ends = e.groupBy("event_type", "day").agg(F.max_by("user_id", F.struct("ts", "event_id")).alias("tail"))
    chained = ends.withColumn("before", F.lag("tail").over(Window.partitionBy("event_type").orderBy("day"))).select("event_type", "day", "before")
    return normalize(rows.join(chained, ["event_type", "day"]).select(F.when(F.col("k") == 1, F.col("before")).otherwise(F.col("src")).alias("src"), "dst"))


def copurchase_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of one order, lower line number to higher; an order is small, so the inequality join is too."""
    a = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    b = a.select(F.col("l_orderkey").alias("o2"), F.col("l_linenumber").alias("n2"), F.col("l_partkey").alias("dst"))
    return normalize(a.join(b, (a.l_orderkey == b.o2) & (a.l_linenumber < b.n2)).select(F.col("l_partkey").alias("src"), "dst"))


#: Vectors that a block of the nearest-neighbour search has, about.
VECTOR_BLOCK = 2000


def nearest(spark: SparkSession, sf_dir: str, top: int = 5, digits: int = 5, rows_per_block: int = VECTOR_BLOCK) -> DataFrame:
    """vec_id, near, cos, rank: the `top` nearest vectors of the same label, ties by id.

    Vectors are dealt over blocks; each pair of blocks of a label is one matrix product, of which only `top` rows a vector
    leave the task. Vectors without a cosine (zero, null or other length) are nobody's neighbours.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x")).where("label is not null and embedding is not null")
    blocks = max(1, -(-v.count() // rows_per_block))
    own, every = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    v = v.withColumn("dim", F.size("x")).withColumn("own", own)
    asks = v.select("label", "dim", F.col("own").alias("a"), every.alias("b"), "vec_id", "x", F.lit(True).alias("asks"))
    base = v.select("label", "dim", every.alias("a"), F.col("own").alias("b"), "vec_id", "x", F.lit(False).alias("asks"))

    def best(pdf: pd.DataFrame) -> pd.DataFrame:
        q, o = pdf[pdf["asks"]], pdf[~pdf["asks"]].sort_values("vec_id")
        out = []
        if len(q) and len(o):
            unit = lambda rows: (m := np.array(rows.tolist(), np.float64)) / np.sqrt((m * m).sum(1, keepdims=True))
            ids = o["vec_id"].to_numpy()
            with np.errstate(invalid="ignore", divide="ignore"):
                cos = np.round(unit(q["x"]) @ unit(o["x"]).T, digits)
            for i, row in zip(q["vec_id"].to_numpy(), cos):
                row[(ids == i) | np.isnan(row)] = -np.inf
                at = np.argsort(-row, kind="stable")[:top]  # ids are in order, so ties go to the smallest
                out += [(i, ids[k], row[k]) for k in at if row[k] > -np.inf]
        return pd.DataFrame(out, columns=["vec_id", "near", "cos"])

    lists = asks.unionByName(base).groupBy("label", "dim", "a", "b").applyInPandas(best, "vec_id long, near long, cos double")
    order = Window.partitionBy("vec_id").orderBy(F.desc("cos"), "near")
    return lists.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= top)


def neighbour_graph(spark: SparkSession, sf_dir: str, top: int = 5) -> DataFrame:
    return normalize(nearest(spark, sf_dir, top).select(F.col("near").alias("src"), F.col("vec_id").alias("dst")))


def contacts(spark: SparkSession, sf_dir: str, minutes: int = 10) -> DataFrame:
    """Event pairs of different users within the interval: equi-join on time buckets of that length, then the exact test."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = minutes * 60_000_000
    a = e.select(F.col("event_id").alias("a_id"), F.col("user_id").alias("src"), F.col("us").alias("a_us"), F.explode(F.array(F.floor(F.col("us") / width), F.floor(F.col("us") / width) + 1)).alias("bucket"))
    b = e.select(F.col("event_id").alias("b_id"), F.col("user_id").alias("dst"), F.col("us").alias("b_us"), F.floor(F.col("us") / width).alias("bucket"))
    return a.join(b, "bucket").where((F.col("b_us") > F.col("a_us")) & (F.col("b_us") - F.col("a_us") <= width) & (F.col("src") != F.col("dst"))).select("a_id", "b_id", "src", "dst")


#: Events that a block of users has, about, and the blocks that there are at least.
CONTACT_BLOCK, CONTACT_BLOCKS = 750_000, 3
#: Events that a task looks up at once for some users of a block, and cells (these users x users of the other block) that it marks.
CONTACT_ITEMS, CONTACT_CELLS = 1 << 19, 1 << 23
#: Rows that a task sends at once.
CONTACT_ROWS = 1 << 16


def session_graph(spark: SparkSession, sf_dir: str, minutes: int = 10, plan: str = "auto", rows_per_block: int = CONTACT_BLOCK) -> DataFrame:
    """Users with an event within the interval after one of another user's; each edge once.

    Plan `pairs` joins the events and drops repeated pairs. Plan `blocks` deals the users over blocks; a task has the events of two
    blocks and sends each pair of users once, so what moves are events, each to two tasks a block. `auto` moves the fewer rows,
    as far as counts by time bucket tell.
    """
    e = table(spark, sf_dir, "events").select(F.col("user_id").cast("long").alias("user"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).where("user is not null and us is not null")
    width = minutes * 60_000_000
    n = e.groupBy(F.floor(F.col("us") / width).alias("bucket")).agg(F.count("*").alias("n"))
    after = n.select((F.col("bucket") - 1).alias("bucket"), F.col("n").alias("m"))
    rows, pairs = n.join(after, "bucket", "left").agg(F.sum("n"), F.sum(F.col("n") * (F.col("n") + F.coalesce("m", F.lit(0))).cast("double") / 2)).first()
    blocks = max(CONTACT_BLOCKS, -(-(rows or 0) // rows_per_block))
    if plan == "pairs" or (plan == "auto" and (pairs or 0) <= 2 * blocks * (rows or 0)):
        return normalize(contacts(spark, sf_dir, minutes))
    own, every = F.pmod(F.xxhash64("user"), F.lit(blocks)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    first = e.select(own.alias("a"), every.alias("b"), "user", "us", F.lit(True).alias("first"))
    then = e.select(every.alias("a"), own.alias("b"), "user", "us", F.lit(False).alias("first"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(batches).select(["first", "user", "us"])
        sides = [t.filter(t["first"]), t.filter(pc.invert(t["first"]))]
        del t
        yield from met(*(c.to_numpy() for side in sides for c in side.columns[1:]), width)

    return first.unionByName(then).groupBy("a", "b").applyInArrow(run, "src long, dst long")


def met(src: np.ndarray, at: np.ndarray, dst: np.ndarray, later: np.ndarray, width: int) -> Iterator[pa.RecordBatch]:
    """Edges from users `src` with events at `at` to users `dst` with events at `later`, at most `width` after. The stretches of later
    events that belong to one user are cut where they overlap, so no event is looked up twice for a user."""
    order = np.lexsort((at, src))
    src, at = src[order], at[order]
    order = np.argsort(later, kind="stable")
    later = later[order]
    ids, place = np.unique(dst[order], return_inverse=True)
    lo, hi = np.searchsorted(later, at, "right"), np.searchsorted(later, at + width, "right")
    same = src[1:] == src[:-1]
    lo[1:][same] = np.maximum(lo[1:][same], hi[:-1][same])
    users, start = np.unique(src, return_index=True)
    start = np.append(start, len(src))
    items = np.concatenate([[0], np.cumsum(hi - lo)])
    upto, some, i = items[start], max(1, CONTACT_CELLS // max(1, len(ids))), 0
    while i < len(users) and len(ids):
        j = min(i + some, max(i + 1, int(np.searchsorted(upto, upto[i] + CONTACT_ITEMS, "right")) - 1), len(users))
        k = slice(start[i], start[j])
        size = hi[k] - lo[k]
        row = np.repeat(np.repeat(np.arange(j - i), np.diff(start[i : j + 1])), size)
        marks = np.zeros((j - i, len(ids)), bool)
        marks[row, place[np.repeat(lo[k] - (items[k] - items[start[i]]), size) + np.arange(len(row))]] = True
        u, v = np.nonzero(marks)
        u, v = users[i + u], ids[v]
        u, v = (u, v) if (other := u != v).all() else (u[other], v[other])
        for x in range(0, len(u), CONTACT_ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(u[x : x + CONTACT_ROWS]), pa.array(v[x : x + CONTACT_ROWS])], names=["src", "dst"])
        i = j


def trade_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, flow: lines from supplier nation to customer nation."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("src"))
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("dst"))
    rows = li.join(s, li.l_suppkey == s.s_suppkey).join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey)
    return rows.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("flow"))


ROLES = ("system", "user", "assistant")


def dialog_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, flow between roles of following turns, as numbers in the order of ROLES."""
    w = Window.partitionBy("conv_id").orderBy("turn", "role")
    number = F.array_position(F.array(*[F.lit(r) for r in ROLES]), F.col("role")).cast("long") - 1
    t = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", number.alias("r")).where("r >= 0")
    steps = t.select(F.lag("r").over(w).alias("src"), F.col("r").alias("dst")).where("src is not null and src <> dst")
    return steps.groupBy("src", "dst").agg(F.count("*").alias("flow"))


def nodes_of(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    """Node sets from the dimension tables, isolated nodes included."""
    pick = {"W1": ("customer", "c_custkey"), "W2": ("events", "user_id"), "W3": ("part", "p_partkey"), "W4": ("embeddings", "vec_id"), "W5": ("events", "user_id"), "W6": ("nation", "n_nationkey")}
    if graph == "W7":
        return spark.range(len(ROLES)).toDF("node")
    name, col = pick[graph]
    return table(spark, sf_dir, name).select(F.col(col).cast("long").alias("node")).where("node is not null").distinct()


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """W1 … W7 by name; W8 is W1 with both directions; `W2s`, `W3s` likewise."""
    build = {"W1": adoption_graph, "W2": event_graph, "W3": copurchase_graph, "W4": neighbour_graph, "W6": trade_flows, "W7": dialog_flows}
    if name == "W8":
        return normalize(adoption_graph(spark, sf_dir), symmetrize=True)
    if name.endswith("s"):
        return normalize(graph(spark, sf_dir, name[:-1]), symmetrize=True)
    if name == "W5":
        return session_graph(spark, sf_dir)  # has each edge once, and may be too many to be dealt anew
    return normalize(build[name](spark, sf_dir))


def degrees(edges: DataFrame) -> DataFrame:
    both = edges.select(F.col("dst").alias("node"), F.lit(1).alias("i"), F.lit(0).alias("o")).unionByName(edges.select(F.col("src").alias("node"), F.lit(0).alias("i"), F.lit(1).alias("o")))
    return both.groupBy("node").agg(F.sum("i").alias("indeg"), F.sum("o").alias("outdeg"))


def adjacency(edges: DataFrame, direction: str = "out") -> DataFrame:
    """node, neighbours (sorted); a hub's list is as long as its degree."""
    key, other = ("src", "dst") if direction == "out" else ("dst", "src")
    return edges.groupBy(F.col(key).alias("node")).agg(F.array_sort(F.collect_set(other)).alias("neighbours"))


def graph_stats(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """n, m, mean degree (in plus out, as undirected graphs count each edge twice), largest in-degree."""
    top = edges.groupBy("dst").agg(F.count("*").alias("d")).agg(F.coalesce(F.max("d"), F.lit(0)).alias("max_indeg"), F.coalesce(F.sum("d"), F.lit(0)).alias("m"))
    return nodes.agg(F.count("*").alias("n")).crossJoin(top).select("n", "m", "max_indeg", F.round(2 * F.col("m") / F.col("n"), 4).alias("mean_degree"))  # one row each


def neighbour_cover(edges: DataFrame, direction: str = "out", include_self: bool = False, nodes: DataFrame | None = None) -> DataFrame:
    """A graph as a coverage instance: node covers its neighbours."""
    a, b = ("src", "dst") if direction == "out" else ("dst", "src")
    rows = edges.select(F.col(a).alias("set_id"), F.col(b).alias("elem_id"))
    if direction == "both":
        rows = edges.select(F.col("src").alias("set_id"), F.col("dst").alias("elem_id")).unionByName(edges.select(F.col("dst").alias("set_id"), F.col("src").alias("elem_id")))
    if include_self and nodes is not None:
        rows = rows.unionByName(nodes.select(F.col("node").alias("set_id"), F.col("node").alias("elem_id")))
    return rows.distinct()


def incidence(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """member(set_id, elem_id) of the coverage instances on the given tables."""
    if name in ("custpart", "suppcust"):
        li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
        o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
        rows = li.join(o, li.l_orderkey == o.o_orderkey)
        pick = ("o_custkey", "l_partkey") if name == "custpart" else ("l_suppkey", "o_custkey")
        return rows.select(F.col(pick[0]).alias("set_id"), F.col(pick[1]).alias("elem_id")).distinct()
    if name == "doctoken":
        words = F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), 1)))
        return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("set_id"), words.alias("elem_id")).distinct()
    if name == "pagelink":
        links = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)))
        return table(spark, sf_dir, "pages").select(F.col("page_id").alias("set_id"), links.alias("elem_id")).distinct()
    if name == "userkind":
        kind = F.concat_ws("#", "event_type", F.get_json_object("props", "$.k"))
        return table(spark, sf_dir, "events").select(F.col("user_id").alias("set_id"), kind.alias("elem_id")).distinct()
    if name.startswith("near_"):
        return neighbour_cover(graph(spark, sf_dir, name[5:]))
    raise ValueError(name)
