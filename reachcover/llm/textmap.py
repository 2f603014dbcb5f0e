"""Arrow plumbing shared by the text operators: one narrow pass over whole texts, no shuffle."""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..session import shared_folder

#: Texts are handed to Python code in slices of about this many bytes, so memory follows the slice and not the batch.
BLOCK_BYTES = 1 << 20


def ddl(text: str) -> T.StructType:
    return T._parse_datatype_string(text) if not isinstance(text, T.StructType) else text


#: Rows of an Arrow batch between Spark and Python; texts are long, and both sides hold a whole batch.
BATCH_ROWS = 1000


def small_batches(df: DataFrame) -> DataFrame:
    """Lower the session's Arrow batch size where it is larger; a setting that may change at run time."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= BATCH_ROWS:
        conf.set(name, str(BATCH_ROWS))
    return df


def map_rows(df: DataFrame, make: Callable[[], Callable[..., dict]], out: str, whole: bool = False, only=None) -> DataFrame:
    """Map Arrow batches of `df` to rows of schema `out` (DDL).

    `make` runs once a task and returns a function that takes one Python list a column and returns a dict of equally
    long output columns. With `whole` the lists hold a full Arrow batch, otherwise slices of about BLOCK_BYTES of the last
    column's text. `only`: a (bitmap, key, inside) triple; rows that it rules out are left out in the same Python worker.
    """
    schema = to_arrow_schema(ddl(out))
    if only is not None:
        bitmap, key, inside = only
        df = df.withColumn("__p", bitmap.position(F.col(key))).drop(*([key] if key.startswith("__") else []))
        test = bitmap.tester(inside)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in batches:
            if only is not None:
                batch = test(batch)
            for part in [batch] if whole else slices(batch, batch.num_columns - 1):
                got = work(*[c.to_pylist() for c in part.columns])
                yield pa.RecordBatch.from_arrays([got[f.name] if isinstance(got[f.name], pa.Array) else pa.array(got[f.name], type=f.type) for f in schema], schema=schema)

    return small_batches(df).mapInArrow(run, ddl(out))


def slices(batch: pa.RecordBatch, text: int) -> Iterator[pa.RecordBatch]:
    """Consecutive rows with about BLOCK_BYTES of text; a longer text stands alone."""
    if not batch.num_rows:
        return
    size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 16)
    lo = 0
    while lo < batch.num_rows:
        done = size[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(size, done + BLOCK_BYTES)))
        yield batch.slice(lo, hi - lo)
        lo = hi


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The two columns that text operators read; other columns, whatever their names, stay in the scan."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


#: Bytes of text that a training sample may bring to the driver.
TRAIN_BYTES = 96 << 20


def within_bytes(sample: DataFrame, limit: int = TRAIN_BYTES) -> DataFrame:
    """sample(__id, __text, …) with one row an id (its smallest text), and of these the first in a hashed order of the ids
    whose texts have `limit` bytes together. The sample has few ids, whatever the table."""
    rest = [c for c in sample.columns if c not in ("__id", "__text")]
    one = keep(sample.groupBy("__id").agg(F.min("__text").alias("__text"), *[F.min(c).alias(c) for c in rest]))
    total, ids = 0, []
    for r in one.select("__id", F.coalesce(F.octet_length("__text"), F.lit(0)).alias("n")).orderBy(F.xxhash64(F.lit("bytes"), "__id"), "__id").collect():
        total += r.n
        if total > limit:
            return one.where(F.col("__id").isin(ids))
        ids.append(r["__id"])
    return one


#: Rows that a partition of a small intermediate table should hold at least.
ROWS_PER_PARTITION = 50_000


def keep(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Cut lineage with a reliable checkpoint in the shared folder that the session names; own folder only if it is unset.

    `rows`: an upper bound of the rows where one is known; the table gets as many partitions as that needs and no more.
    """
    ensure_checkpoint_dir(df.sparkSession)
    if rows is not None:
        df = df.coalesce(rows // ROWS_PER_PARTITION + 1)
    return df.checkpoint(eager=True)


def release(spark) -> None:
    """Let Spark's cleaner drop the shuffle files behind checkpoints; it learns of them from the collectors of both sides."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def ensure_checkpoint_dir(spark) -> None:
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(spark))
