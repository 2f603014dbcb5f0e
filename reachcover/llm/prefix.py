"""Running totals over groups of any size in two levels: totals of bounded blocks, then positions inside each block.

No task ever holds a group: a group's rows are dealt over blocks by a hash of their key, the block totals (one row per
`rows_per_block` rows and group) are summed up in block order, and a window runs inside each block only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ROWS_PER_BLOCK = 8192


def n_blocks(rows: int, rows_per_block: int = ROWS_PER_BLOCK) -> int:
    return max(1, -(-rows // rows_per_block))


def block_of(blocks: int, *key: Column) -> Column:
    return F.pmod(F.xxhash64(F.lit("block"), *key), F.lit(blocks)).cast("int")


def block_starts(stats: DataFrame, group: list[str], order: list[Column]) -> DataFrame:
    """stats(group…, __n, __size, …): adds __row0 and __at0, the rows and sizes of the blocks before."""
    w = Window.partitionBy(*group).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return stats.withColumns({"__row0": F.coalesce(F.sum("__n").over(w), F.lit(0)), "__at0": F.coalesce(F.sum("__size").over(w), F.lit(0))})


def inside(rows: DataFrame, block: list[str], order: list[Column]) -> DataFrame:
    """rows(…, __size, __row0, __at0): adds __row and __at, both counted from 0 over the whole group."""
    w = Window.partitionBy(*block).orderBy(*order)
    upto = w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.withColumns({"__row": F.col("__row0") + F.row_number().over(w) - 1, "__at": F.col("__at0") + F.sum("__size").over(upto) - F.col("__size")})
