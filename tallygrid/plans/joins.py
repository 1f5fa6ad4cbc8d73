"""Joins by time that Spark has no operator for: as-of, and of instants with intervals."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, time: str, keys: Sequence[str] = ()) -> DataFrame:
    """Each row of ``left`` with the columns of the last row of ``right`` at or before its time, null where there is none.

    Both sides go in time order through one window per key, so no pair of rows is formed.
    """
    taken = [c for c in right.columns if c not in (time, *keys)]
    both = left.withColumn("_side", F.lit(1)).unionByName(
        right.select(time, *keys, F.struct(*taken).alias("_found"), F.lit(0).alias("_side")), allowMissingColumns=True
    )
    before = Window.partitionBy(*keys).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_found", F.last("_found", ignorenulls=True).over(before)).where("_side = 1")
    return found.select(*left.columns, *(F.col(f"_found.{c}").alias(c) for c in taken))


def interval_join(instants: DataFrame, intervals: DataFrame, day: str, start: str = "start", end: str = "end", width: int = 32) -> DataFrame:
    """Rows of ``instants`` with every interval [start, end] of days that holds their day, joined by calendar bins of ``width`` days."""
    bin_of = lambda c: F.floor(F.unix_date(c) / width).cast("int")
    binned = intervals.withColumn("_bin", F.explode(F.sequence(bin_of(F.col(start)), bin_of(F.col(end)))))
    return instants.withColumn("_bin", bin_of(F.col(day))).join(binned, "_bin").where(F.col(day).between(F.col(start), F.col(end))).drop("_bin")
