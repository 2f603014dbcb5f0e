"""Minimum-cost-flow resharding: from old shard sizes and new capacities, the block transfers that move the fewest bytes.

The flow is solved on the shard graph (old shards x new shards, driver-side, as large as the two shard counts). Bytes that
stay cost nothing, other bytes cost one each or an entry of a given matrix. Each flow is a stretch of the old shard's
byte line; a row belongs to the stretch that holds its middle byte. Positions on the line come from two-level running
totals, so no shard is ever held by one task.

Size of a row: UTF-8 bytes of its text (null: none) plus 1. Repeated rows are dealt like any others. An empty
table gives an empty result. Rows with a null id are dealt too.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .prefix import ROWS_PER_BLOCK, block_of, block_starts, inside, n_blocks
from .textmap import keep

SHARDS = 8
OLD_SHARDS = 6


def min_cost_flow(supply: list[int], capacity: list[int], cost: list[list[int]]) -> dict[tuple[int, int], int]:
    """Send all supply into the capacities at least cost: successive shortest paths with potentials on the bipartite graph."""
    if sum(supply) > sum(capacity):
        raise ValueError("the capacities hold less than the old shards")
    n, m = len(supply), len(capacity)
    flow: dict[tuple[int, int], int] = {}
    left, room, pot = list(supply), list(capacity), [0] * (n + m)
    while any(left):
        dist, via = [None] * (n + m), [None] * (n + m)
        heap = [(0, s) for s in range(n) if left[s]]
        best = {s: 0 for _, s in heap}
        while heap:
            d, u = heapq.heappop(heap)
            if dist[u] is not None:
                continue
            dist[u] = d
            edges = ((n + t, cost[u][t]) for t in range(m)) if u < n else ((s, -cost[s][u - n]) for s in range(n) if flow.get((s, u - n)))
            for v, c in edges:
                nd = d + c + pot[u] - pot[v]
                if dist[v] is None and nd < best.get(v, 1 << 62):
                    best[v], via[v] = nd, u
                    heapq.heappush(heap, (nd, v))
        reach = [d for d in dist if d is not None]
        pot = [p + (d if d is not None else max(reach)) for p, d in zip(pot, dist)]
        end = min((v for v in range(n, n + m) if dist[v] is not None and room[v - n]), key=lambda v: (pot[v], v))
        path = [end]
        while via[path[-1]] is not None:
            path.append(via[path[-1]])
        path.reverse()
        steps = list(zip(path, path[1:]))
        amount = min([left[path[0]], room[end - n], *(flow[v, u - n] for u, v in steps if u >= n)])
        for u, v in steps:
            if u < n:
                flow[u, v - n] = flow.get((u, v - n), 0) + amount
            else:
                flow[v, u - n] -= amount
        left[path[0]] -= amount
        room[end - n] -= amount
    return {k: v for k, v in flow.items() if v}


def equal_capacities(total: int, shards: int) -> list[int]:
    return [total // shards + (k < total % shards) for k in range(shards)]


def stretches(flow: dict[tuple[int, int], int]) -> list[tuple[int, int, int, int]]:
    """(old, new, from byte, to byte) on each old shard's line; what stays comes first."""
    out, at = [], {}
    for s, t in sorted(flow, key=lambda k: (k[0], k[0] != k[1], k[1])):
        a = at.get(s, 0)
        out.append((s, t, a, a + flow[s, t]))
        at[s] = a + flow[s, t]
    return out


def moved_bytes(flow: dict[tuple[int, int], int]) -> int:
    return sum(v for (s, t), v in flow.items() if s != t)


def row_size(text: str = "text") -> Column:
    return F.coalesce(F.octet_length(F.col(text)), F.lit(0)).cast("long") + 1


def row_crc(text: str = "text") -> Column:
    return F.crc32(F.coalesce(F.col(text), F.lit("")))


def hashed_shard(shards: int = OLD_SHARDS, id_col: str = "doc_id") -> Column:
    return F.pmod(F.xxhash64(F.lit("old shard"), F.col(id_col)), F.lit(shards)).cast("int")


def reshard(docs: DataFrame, shards: int = SHARDS, old: Column | None = None, old_shards: int = OLD_SHARDS, capacities: list[int] | None = None, cost: list[list[int]] | None = None, carry: bool = False, id_col: str = "doc_id", text_col: str = "text", rows_per_block: int = ROWS_PER_BLOCK) -> DataFrame:
    """doc_id, size, text_crc32, old_shard, shard, slot; with `carry` all columns of docs and then shard and slot. Columns of
    docs that are called shard or slot already stay as shard_before and slot_before.

    `old` gives the shard in which a row lies now (0 … old_shards-1). Without it the table is taken to lie in `old_shards`
    shards by a hash of the id; their sizes are measured. With `carry`, the texts are shuffled once.
    """
    base = docs.select(*([F.struct(*[F.col(c) for c in docs.columns]).alias("__row_data")] if carry else []), F.col(id_col).cast("long").alias("__id"), row_size(text_col).alias("__size"), row_crc(text_col).alias("__crc"), F.coalesce(old if old is not None else hashed_shard(old_shards, id_col), F.lit(0)).alias("__old"))
    light = base.select("__id", "__size", "__crc", "__old")
    sums = {r["__old"]: (r.b, r.n) for r in light.groupBy("__old").agg(F.sum("__size").alias("b"), F.count("*").alias("n")).collect()}
    supply = [sums.get(s, (0, 0))[0] for s in range(old_shards)]
    blocks = n_blocks(sum(n for _, n in sums.values()), rows_per_block)
    flow = min_cost_flow(supply, capacities or equal_capacities(sum(supply), shards), cost or [[int(s != t) for t in range(shards)] for s in range(old_shards)])
    plan = stretches(flow)

    ids = block_of(blocks, F.col("__id"), F.col("__crc"))
    totals = block_starts(light.groupBy("__old", ids.alias("__block")).agg(F.sum("__size").alias("__size"), F.count("*").alias("__n")), ["__old"], [F.col("__block")]).drop("__size", "__n")
    to = F.lit(None).cast("int")
    for s, t, _, b in reversed(plan):  # the first stretch of the row's old shard that ends behind its middle
        last = b == max(x[3] for x in plan if x[0] == s)
        to = F.when((F.col("__old") == s) & (F.lit(True) if last else F.col("__at") * 2 + F.col("__size") < 2 * b), F.lit(t)).otherwise(to)

    def placed(rows: DataFrame) -> DataFrame:
        rows = rows.withColumn("__block", ids).join(totals, ["__old", "__block"])
        return inside(rows, ["__old", "__block"], [F.xxhash64("__id"), F.col("__id"), F.col("__crc"), F.col("__size")]).withColumn("__shard", to)

    done = placed(light) if carry else keep(placed(light))
    starts, offset = {}, {}
    for r in sorted(done.groupBy("__shard", "__old").agg(F.min("__row").alias("a"), F.count("*").alias("n")).collect(), key=lambda r: (r["__shard"], r["__old"])):
        starts[r["__old"], r["__shard"]] = offset.get(r["__shard"], 0) - r.a
        offset[r["__shard"]] = offset.get(r["__shard"], 0) + r.n
    slot = F.col("__row")
    for (s, t), d in starts.items():
        slot = F.when((F.col("__old") == s) & (F.col("__shard") == t), F.col("__row") + F.lit(d)).otherwise(slot)
    rows = placed(base) if carry else done
    if carry:
        return rows.select(*[F.col("__row_data")[c].alias(f"{c}_before" if c in ("shard", "slot") else c) for c in docs.columns], F.col("__shard").alias("shard"), slot.cast("long").alias("slot"))
    return rows.select(F.col("__id").alias("doc_id"), F.col("__size").alias("size"), F.col("__crc").alias("text_crc32"), F.col("__old").alias("old_shard"), F.col("__shard").alias("shard"), slot.cast("long").alias("slot"))


def rewrite(resharded: DataFrame, path: str) -> None:
    """Write the rows into one folder a shard, in slot order; only shards that are given are replaced."""
    spark = resharded.sparkSession
    mode = spark.conf.get("spark.sql.sources.partitionOverwriteMode")
    spark.conf.set("spark.sql.sources.partitionOverwriteMode", "dynamic")
    try:
        resharded.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.mode("overwrite").partitionBy("shard").parquet(path)
    finally:
        spark.conf.set("spark.sql.sources.partitionOverwriteMode", mode)


def affected(flow: dict[tuple[int, int], int]) -> set[int]:
    """Shards that give rows to another one or take some."""
    return {x for (s, t) in flow if s != t for x in (s, t)}


def reshard_in_place(spark: SparkSession, path: str, shards: int = SHARDS, capacities: list[int] | None = None, cost: list[list[int]] | None = None, id_col: str = "doc_id", text_col: str = "text", rows_per_block: int = ROWS_PER_BLOCK) -> set[int]:
    """Deal a folder that `rewrite` wrote over another number of shards; gives the affected ones. Only these are written,
    and the folders of those that are left without rows go. Until the latter are gone, moved rows are there twice."""
    docs = spark.read.parquet(path)
    held = {r["shard"]: r.b for r in docs.groupBy("shard").agg(F.sum(row_size(text_col)).alias("b")).collect()}
    if not held:
        return set()
    old_shards = max(held) + 1
    supply = [held.get(s, 0) for s in range(old_shards)]
    costs = cost or [[int(s != t) for t in range(shards)] for s in range(old_shards)]
    sizes = capacities or equal_capacities(sum(supply), shards)
    changed = affected(min_cost_flow(supply, sizes, costs))
    before = docs.select("shard", F.input_file_name().alias("file")).where(F.col("shard").isin(sorted(changed))).distinct().collect()
    rows = reshard(docs, shards, F.col("shard"), old_shards, sizes, costs, True, id_col, text_col, rows_per_block).drop("shard_before", "slot_before")
    rewrite(rows.where(F.col("shard").isin(sorted(changed))), path)
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    for r in before:  # a shard that was written anew has lost its old files
        old = hadoop(spark.sparkContext._jvm.java.net.URI(r.file))
        fs = old.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        if fs.exists(old):
            fs.delete(old.getParent(), True)
    return changed
