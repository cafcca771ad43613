"""Joins by time that the event tables need: the nearest earlier row, and the interval that holds a row."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str, name: str) -> DataFrame:
    """``left`` with ``name``, the ``value`` of the latest row of ``right`` of the same key that is not later; the greatest of equals.

    One shuffle by key of both sides together, then a running last value; a left row sees right rows of its own time.
    """
    a = left.select(*left.columns, F.lit(None).cast(right.schema[value].dataType).alias("__value"), F.lit(1).alias("__side"))
    b = right.select(*(F.col(c) if c in (key, at) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.col(value).alias("__value"), F.lit(0).alias("__side"))
    order = Window.partitionBy(key).orderBy(at, "__side", F.col("__value").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    held = a.unionByName(b).withColumn(name, F.last("__value", ignorenulls=True).over(order))
    return held.where("__side = 1").drop("__value", "__side")


def interval_join(rows: DataFrame, intervals: DataFrame, key: str, at: Column, begin: Column, end: Column, cell: int) -> DataFrame:
    """Pairs of rows and intervals of one key with ``begin <= at < end`` (whole numbers): an equi-join on key and cell of the line, then the exact test.

    An interval lies in every cell that it touches, a row in one, so no pair is met twice.
    """
    cells = F.explode(F.sequence(F.floor(F.col("__begin") / cell), F.floor((F.col("__end") - 1) / cell)))
    spread = intervals.withColumn("__begin", begin).withColumn("__end", end).where("__begin < __end").withColumn("__cell", cells)
    placed = rows.withColumn("__at", at).withColumn("__cell", F.floor(F.col("__at") / cell))
    return placed.join(spread, [key, "__cell"]).where("__begin <= __at and __at < __end").drop("__begin", "__end", "__at", "__cell")
