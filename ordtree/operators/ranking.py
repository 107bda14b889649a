"""Positions in a total order without a single-partition window."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ordtree.operators.storage import stored


def sorted_parts(df: DataFrame, order: list[Column], expand: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """The table range partitioned and sorted, with each row's partition and its place there in ``_at``; stored."""
    spread = df.repartitionByRange(*order).sortWithinPartitions(*order)
    return stored((expand(spread) if expand else spread).withColumn("_at", F.monotonically_increasing_id()), "positions")


def part_and_row() -> tuple[Column, Column]:
    """A row's partition and its place in it, from 0."""
    return F.shiftrightunsigned("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)


def with_positions(df: DataFrame, order: list[Column], name: str, expand: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Add ``name``: the 1-based position in ``order`` (which must be total) over the whole table.

    Rows are range partitioned and sorted; a row's position is its place in its partition
    plus the sizes of earlier partitions, which are one row each. ``expand`` may turn sorted
    rows into several in their place, which are counted one by one.
    """
    placed = sorted_parts(df, order, expand)
    part, row = part_and_row()
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    # One row for each partition; the window over them is as small.
    before = Window.partitionBy(F.lit(0)).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    return placed.withColumn("_part", part).join(F.broadcast(base), "_part").withColumn(name, F.col("_base") + row + 1).drop("_at", "_part", "_base")


def with_ranks(df: DataFrame, group: list[str], order: list[Column], name: str) -> DataFrame:
    """Add ``name``: the 1-based rank in ``order`` within ``group``, also for groups larger than a task."""
    placed = with_positions(df, [*(F.col(g).asc() for g in group), *order], "_pos")
    least = placed.groupBy(*group).agg(F.min("_pos").alias("_least"))
    return placed.join(least, group).withColumn(name, (F.col("_pos") - F.col("_least") + 1).cast("int")).drop("_pos", "_least")
