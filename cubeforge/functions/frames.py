"""Frames around a cube: ranking, analytic and moving windows, as-of and interval joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def top_cells(cube_rows: DataFrame, value: str, n: int, ties: list[str]) -> DataFrame:
    """The n largest cells of each cuboid; Spark keeps n rows a task before the shuffle."""
    order = Window.partitionBy("gid").orderBy(F.desc(value), *[F.asc_nulls_first(t) for t in ties])
    return cube_rows.withColumn("place", F.row_number().over(order)).where(F.col("place") <= n)


def last_before(left: DataFrame, right: DataFrame, by: str, at: str, value: str) -> DataFrame:
    """As-of join without a range join: the last ``value`` of ``right`` at or before each row of ``left``, same ``by``.

    One shuffle on ``by`` and one ordered window; a user with very many events is one sorted partition.
    """
    names = [c for c in left.columns if c not in (by, at)]
    none = [F.lit(None).cast(left.schema[c].dataType).alias(c) for c in names]
    both = left.select(by, at, *names, F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(1).alias("__left"))
    both = both.unionByName(right.select(by, at, *none, F.col(value).alias("__v"), F.lit(0).alias("__left")))
    frame = Window.partitionBy(by).orderBy(at, "__left").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("found", F.last("__v", ignorenulls=True).over(frame)).where("__left = 1").drop("__v", "__left")


def within(left: DataFrame, right: DataFrame, on: Column, at: Column, low: Column, high: Column) -> DataFrame:
    """Interval join: equality and a bounded range."""
    return left.join(right, on & at.between(low, high))
