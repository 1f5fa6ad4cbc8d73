"""Exact counts: the built-in distinct, and the sort-based scan for changes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def exact_distinct(df: DataFrame, ids: Sequence[str], by: Sequence[str] = ()) -> DataFrame:
    """One count per id column, all in one aggregate."""
    return df.groupBy(*by).agg(*(F.countDistinct(c).alias(f"n_{c}") for c in ids))


def exact_sorted(df: DataFrame, id_column: str, runs: int = 1024) -> DataFrame:
    """Sorted runs: equal ids meet in one of ``runs`` sorted runs; count the places where the id changes."""
    order = Window.partitionBy(F.pmod(F.xxhash64(id_column), F.lit(runs))).orderBy(id_column)
    before = F.lag(id_column).over(order)
    changed = df.where(F.col(id_column).isNotNull()).select((before.isNull() | (F.col(id_column) != before)).cast("long").alias("new"))
    return changed.agg(F.coalesce(F.sum("new"), F.lit(0)).alias("n"))
