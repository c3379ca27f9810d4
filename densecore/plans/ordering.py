"""Global row numbers by a total order, without a single-task window.

Rows are dealt by range, sorted within partitions and numbered by partition and place; one count per
partition then turns the local numbers into global ones. The table of offsets has one row per
partition, so its size is bounded by the number of shuffle partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from densecore.storage import stage

_PLACE_BITS = 33  # monotonically_increasing_id keeps the place within a partition in the low 33 bits


def sorted_stage(df: DataFrame, order: list[Column], label: str) -> DataFrame:
    """``df`` range-partitioned and sorted by ``order``, staged, with ``_part`` and ``_place`` (from 0)."""
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order)
    marked = ranged.withColumn("_at", F.monotonically_increasing_id())
    marked = marked.withColumn("_part", F.shiftright("_at", _PLACE_BITS))
    marked = marked.withColumn("_place", F.col("_at").bitwiseAND((1 << _PLACE_BITS) - 1)).drop("_at")
    return stage(marked, label)


def part_offsets(staged: DataFrame) -> DataFrame:
    """``_part``, ``_before`` (rows of the table in earlier partitions) and ``_rows``."""
    counts = staged.groupBy("_part").agg(F.count(F.lit(1)).alias("_rows"))
    before = F.sum("_rows").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    return counts.withColumn("_before", F.coalesce(before, F.lit(0)))


def with_row_number(df: DataFrame, order: list[Column], name: str, label: str = "rows") -> DataFrame:
    """``df`` with a gapless BIGINT ``name`` from 0 in ``order``; equal rows may swap numbers among themselves."""
    staged = sorted_stage(df, order, label)
    numbered = staged.join(F.broadcast(part_offsets(staged).drop("_rows")), "_part")
    return numbered.withColumn(name, F.col("_before") + F.col("_place")).drop("_part", "_place", "_before")
