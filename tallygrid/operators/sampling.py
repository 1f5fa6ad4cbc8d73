"""The sampling baselines: estimate from a part of the rows, chosen by a hash of the row key."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.functions.hashing import canonical_id


def row_sample(df: DataFrame, key: Sequence[str], per_mille: int) -> DataFrame:
    """Rows whose key hashes below the share: the same rows on every run."""
    return df.where(canonical_id(*key) % 1000 < per_mille)


def _counted(sample: DataFrame, id_column: str) -> DataFrame:
    return sample.groupBy(id_column).agg(F.count("*").alias("c"))


def scale_up(sample: DataFrame, id_column: str, share: float) -> DataFrame:
    """Distinct of the sample over the share of rows."""
    return _counted(sample, id_column).agg((F.count("*") / F.lit(share)).alias("estimate"))


def root_scale(sample: DataFrame, id_column: str, share: float) -> DataFrame:
    """Ids seen once scaled by the root of the inverse share, all others as seen."""
    once: Column = F.count_if(F.col("c") == 1)
    return _counted(sample, id_column).agg((once * F.sqrt(F.lit(1 / share)) + (F.count("*") - once)).alias("estimate"))


def frequencies(sample: DataFrame, id_column: str) -> DataFrame:
    """How many ids occur once, twice, ...: the state of frequency-based estimators."""
    return _counted(sample, id_column).groupBy("c").agg(F.count("*").alias("ids"))


def singletons_doubletons(sample: DataFrame, id_column: str) -> DataFrame:
    """Seen plus f1 (f1 - 1) / (2 (f2 + 1)): a lower bound from frequencies of frequencies."""
    f = lambda k: F.coalesce(F.sum(F.when(F.col("c") == k, F.col("ids"))), F.lit(0))
    seen = F.coalesce(F.sum("ids"), F.lit(0))
    return frequencies(sample, id_column).agg((seen + f(1) * (f(1) - 1) / (2.0 * (f(2) + 1))).alias("estimate"))
