"""Streams over the events table: windows, late data, duplicates, joins, the adoption sequence, and coverage counts kept up to date."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import shared_folder
from ..sources.tables import table


def event_stream(spark: SparkSession, sf_dir: str, files: str = "events.parquet") -> DataFrame:
    """The events as a stream, with ts as a zoned timestamp, which watermarks need."""
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("pathGlobFilter", files).parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def checkpoint_folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run until the source is read to its end and give all output rows (Parquet in append mode, the last state otherwise)."""
    spark = stream.sparkSession
    folder = checkpoint_folder(spark)
    if mode == "append":
        q = stream.writeStream.outputMode(mode).format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")
    last: list[str] = []

    def put(batch: DataFrame, number: int) -> None:
        where = f"{folder}/out-{number}"
        batch.write.mode("overwrite").parquet(where)
        last[:] = [where]

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(last[0]) if last else spark.createDataFrame([], stream.schema)


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    w = F.window("ts", length)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, length: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", length, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def daily_with_watermark(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Finished days only; rows later than the delay are dropped."""
    return tumbling(events.withWatermark("ts", delay))


def dedupe(events: DataFrame, delay: str = "40 days") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def interval_join(left: DataFrame, right: DataFrame, minutes: int = 30) -> DataFrame:
    """Purchase after click of the same user within the interval, both sides streams."""
    a = left.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id")).withWatermark("click_ts", "1 day")
    b = right.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("buy_ts"), F.col("event_id").alias("buy_id")).withWatermark("buy_ts", "1 day")
    return a.join(b, F.expr(f"u = user_id and buy_ts > click_ts and buy_ts <= click_ts + interval {minutes} minutes")).select("click_id", "buy_id", "user_id")


def static_join(events: DataFrame, users: DataFrame) -> DataFrame:
    """users(user_id, …): a small or large static side."""
    return events.join(users, "user_id")


def last_user(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """Edges from the previous user of a key to each next one; late rows, before what was seen, are dropped."""
    seen, prev = state.get if state.exists else (-1, None)
    rows = pd.concat(list(batches)).sort_values(["us", "event_id"])
    out = []
    for us, user in zip(rows["us"], rows["user_id"]):
        if us < seen:
            continue
        if prev is not None and prev != user:
            out.append((prev, user))
        seen, prev = us, user
    state.update((int(seen), int(prev) if prev is not None else -1))
    yield pd.DataFrame(out, columns=["src", "dst"])


def adoption_edges(events: DataFrame) -> DataFrame:
    """Stream of (src, dst) of the event graph by keyed state; repeats included."""
    rows = events.select("event_type", "user_id", "event_id", F.unix_micros("ts").alias("us"))
    return rows.groupBy("event_type").applyInPandasWithState(last_user, "src long, dst long", "us long, user long", "append", "NoTimeout")


def stream_marginals(members: DataFrame, sink: Callable[[DataFrame], None], folder: str | None = None):
    """Counts of a growing member(set_id, elem_id) stream: each batch is summed alone and merged into the kept counts.

    The counts after batch n are a table of their own, made from those after batch n - 1, so a batch that comes again
    replaces its table and counts once. With the same `folder` a query that was stopped goes on.
    """
    spark = members.sparkSession
    folder = folder or checkpoint_folder(spark)

    def merge(batch: DataFrame, number: int) -> None:
        from ..operators.coverage import marginals, merge_marginals

        new = marginals(batch)
        if number:
            new = merge_marginals(spark.read.schema(new.schema).parquet(f"{folder}/counts/{number - 1}"), new)
        new.write.mode("overwrite").parquet(f"{folder}/counts/{number}")
        sink(spark.read.schema(new.schema).parquet(f"{folder}/counts/{number}"))

    return members.writeStream.outputMode("append").foreachBatch(merge).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
