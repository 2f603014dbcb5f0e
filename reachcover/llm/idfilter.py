"""A hashed bitmap of a key column, small enough to send everywhere, that spares a shuffle of texts nobody asks for.

It may pass keys that are not in the set, never the other way round, so it stands before an exact join. The bitmap is
aggregated by Spark and has at most MAX_BITS bits whatever the data; beyond its best load it only passes more.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textmap import small_batches

MIN_BITS, MAX_BITS, PER_KEY = 1 << 15, 1 << 28, 16


class KeyBitmap:
    def __init__(self, keys: DataFrame, key: str):
        count = keys.count()
        self.bits = MIN_BITS
        while self.bits < min(MAX_BITS, PER_KEY * count):
            self.bits *= 2
        pos = self.position(F.col(key))
        rows = keys.select(pos.alias("p")).groupBy(F.shiftright("p", 15).alias("part")).agg(F.bitmap_construct_agg(F.col("p").bitwiseAND(32767)).alias("bits")).collect()
        data = np.zeros(self.bits // 8, np.uint8)
        for r in rows:
            raw = np.frombuffer(bytes(r.bits), np.uint8)
            data[r.part * 4096 : r.part * 4096 + len(raw)] = raw
        self.data = keys.sparkSession.sparkContext.broadcast(data)

    def free(self) -> None:
        """Once what read it is checkpointed, nothing needs the bitmap any more."""
        self.data.destroy()

    def position(self, key: Column) -> Column:
        return F.pmod(F.xxhash64(F.lit("bitmap"), key), F.lit(self.bits)).cast("long")

    def tester(self, inside: bool = True):
        """Function that keeps the rows of a batch whose key may be in the set (or, exactly, the others) by its last column, and drops that column."""
        data = self.data

        def test(batch: pa.RecordBatch) -> pa.RecordBatch:
            bits, p = data.value, batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False)
            hit = ((bits[p >> 3] >> (p & 7).astype(np.uint8)) & 1).astype(bool)
            return batch.select(range(batch.num_columns - 1)).filter(pa.array(hit == inside))

        return test

    def only(self, rows: DataFrame, key: str, inside: bool = True) -> DataFrame:
        """Rows whose key may be in the set; with inside=False the others, exactly the rest."""
        test = self.tester(inside)

        def run(batches):
            for b in batches:
                yield test(b)

        return small_batches(rows).withColumn("__p", self.position(F.col(key))).mapInArrow(run, rows.schema)
