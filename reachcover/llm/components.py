"""Connected components of an edge table by hooking and pointer jumping, in joins and partial aggregates only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textmap import ROWS_PER_PARTITION, keep

#: Rounds grow with the logarithm of the longest chain: 9 for one of 5,000 nodes in random order.
MAX_ROUNDS = 60


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): the smallest node that each node of an edge can reach. Nodes without an edge are not in it.

    A round gives each node the least label among its own and its neighbours', then gives all nodes of a label the least
    that any of them got, and then each that label's own new label. So whole labels merge at once and a chain needs
    rounds by its logarithm. State goes through reliable checkpoints, nothing is collected but a count.
    """
    both = keep(edges.select(F.col(a).alias("x"), F.col(b).alias("y")).unionByName(edges.select(F.col(b).alias("x"), F.col(a).alias("y"))).where("x <> y").distinct())
    rows = both.count()
    both = both.coalesce(rows // ROWS_PER_PARTITION + 1)
    labels = keep(both.groupBy("x").agg(F.min("y").alias("m")).select(F.col("x").alias("node"), F.least("x", "m").alias("component")), rows)
    for _ in range(MAX_ROUNDS):
        near = both.join(labels.select(F.col("node").alias("y"), F.col("component").alias("c")), "y").groupBy("x").agg(F.min("c").alias("c"))
        step = keep(labels.join(near, labels.node == near.x).select("node", F.col("component").alias("was"), F.least("component", "c").alias("next")), rows)
        best = step.groupBy(F.col("was").alias("label")).agg(F.min("next").alias("best"))
        hooked = keep(step.join(best, step.was == best.label).select("node", "was", F.least("next", "best").alias("next")), rows)
        far = hooked.select(F.col("node").alias("j"), F.col("next").alias("jump"))
        step = keep(hooked.join(far, hooked.next == far.j).select("node", "was", F.least("next", "jump").alias("component")), rows)
        changed = step.where("component <> was").count()
        labels = step.select("node", "component")
        if not changed:
            return labels
    raise RuntimeError(f"components did not settle in {MAX_ROUNDS} rounds")
