"""Readers and writers: given tables, edge lists in several formats, seeds, bucketed edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False)])
WEIGHTED_SCHEMA = T.StructType([*EDGE_SCHEMA.fields, T.StructField("p", T.DoubleType())])
SEED_SCHEMA = T.StructType([T.StructField("step", T.IntegerType()), T.StructField("node", T.LongType()), T.StructField("gain", T.LongType()), T.StructField("covered", T.LongType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", weighted: bool = False, sep: str = "\t", comment: str = "#", infer: bool = False) -> DataFrame:
    """Edge list with an explicit schema; `infer` is for ad-hoc looks at text files only."""
    schema = WEIGHTED_SCHEMA if weighted else EDGE_SCHEMA
    if fmt in ("csv", "tsv", "text"):
        reader = spark.read.option("sep", sep).option("comment", comment)
        return reader.option("inferSchema", True).csv(path).toDF(*schema.names) if infer else reader.schema(schema).csv(path)
    return spark.read.schema(schema).format(fmt).load(path)


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet", sep: str = "\t") -> None:
    w = edges.write.mode("overwrite")
    (w.option("sep", sep).csv(path) if fmt in ("csv", "tsv", "text") else w.format(fmt).save(path))


def bucket_edges(edges: DataFrame, name: str, buckets: int = 64, path: str | None = None) -> DataFrame:
    """Edges bucketed and sorted by head, so that reverse hops join without moving the graph; in the warehouse or under a path."""
    out = edges.write.mode("overwrite").bucketBy(buckets, "dst").sortBy("dst", "src")
    (out.option("path", path) if path else out).saveAsTable(name)
    return edges.sparkSession.table(name)


def write_seeds(seeds: DataFrame, path: str, fmt: str = "parquet") -> None:
    seeds.coalesce(1).write.mode("overwrite").format(fmt).save(path)


def numbered(rows: DataFrame, order: list[str], weight: str | None = None) -> DataFrame:
    """rows with `idx`, their place from 0 in a global order, and with a weight column `upto`, its running total.

    Rows are sorted by range partitions; the offsets of the partitions are as many numbers as there are partitions, and
    no task holds more than its own.
    """
    from ..session import settle

    part = F.spark_partition_id()
    rows = settle(rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__part", part).withColumn("idx", F.monotonically_increasing_id() - F.shiftleft(part.cast("long"), 33)))
    size = F.sum(weight) if weight else F.lit(0)
    starts, at, total = [], 0, 0
    for r in sorted(rows.groupBy("__part").agg(F.count("*").alias("n"), size.alias("size")).collect()):
        starts.append((r["__part"], at, total))
        at, total = at + r["n"], total + r["size"]
    first = rows.sparkSession.createDataFrame(starts, "__part int, __at long, __total long")
    if weight:
        rows = rows.withColumn("upto", F.sum(weight).over(Window.partitionBy("__part").orderBy("idx").rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.join(F.broadcast(first), "__part").withColumn("idx", F.col("idx") + F.col("__at"))
    rows = rows.withColumn("upto", F.col("upto") + F.col("__total")) if weight else rows
    return settle(rows.drop("__part", "__at", "__total"))


def densify(edges: DataFrame, nodes: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """Dense ids in node order for ids of any type: (nodes(node, idx), edges with dense src and dst)."""
    ids = nodes.select(F.col(nodes.columns[0]).alias("node")) if nodes is not None else edges.select(F.col("src").alias("node")).union(edges.select(F.col("dst").alias("node")))
    dense = numbered(ids.where("node is not null").distinct(), ["node"])
    both = edges.join(dense.select(F.col("node").alias("src"), F.col("idx").alias("s")), "src").join(dense.select(F.col("node").alias("dst"), F.col("idx").alias("d")), "dst")
    return dense, both.select(F.col("s").alias("src"), F.col("d").alias("dst"))
