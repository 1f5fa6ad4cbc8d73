"""Maxima of trailing zeros: one for all, or one register per sub-stream."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tallygrid.functions.hashing import Linear, bucket, family, trailing_zeros
from tallygrid.operators.sketch import Method, hashed

#: Of the mean of all registers, and of the mean of the smaller 70 percent.
ALL_REGISTERS, SMALLER_REGISTERS = 0.39701, 1.09295


@dataclass(frozen=True)
class MaxTrail(Method):
    """Two to the longest run of trailing zeros: an order of magnitude."""

    seed: int = 1
    id_how: str = "xx64"

    def hashes(self) -> list[Linear]:
        return family(1, self.seed)

    def updates(self, rows: DataFrame, e: Column, by: Sequence[str], f: Column | None = None) -> DataFrame:
        return rows.select(*by, trailing_zeros(hashed(self, e, f)[0]).alias("top"))

    def fold(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        return states.groupBy(*by).agg(F.max("top").alias("top"))

    def estimate(self, state: DataFrame, by: Sequence[str]) -> DataFrame:
        return state.select(*by, F.coalesce(F.pow(F.lit(2.0), F.col("top")), F.lit(0.0)).alias("estimate"))


@dataclass(frozen=True)
class TrailRegisters(Method):
    """``slots`` registers; ``keep`` below one averages only that share of the smallest; ``cap`` clips a register."""

    slots: int = 64
    keep: float = 1.0
    cap: int = 62
    seed: int = 1
    id_how: str = "xx64"

    def hashes(self) -> list[Linear]:
        return family(2, self.seed)

    def updates(self, rows: DataFrame, e: Column, by: Sequence[str], f: Column | None = None) -> DataFrame:
        pick, h = hashed(self, e, f)
        placed = rows.select(*by, bucket(pick, self.slots).alias("slot"), h.alias("h"))
        return placed.select(*by, "slot", F.least(trailing_zeros(F.col("h")) + 1, F.lit(self.cap)).alias("rank"))

    def fold(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        return states.groupBy(*by, "slot").agg(F.max("rank").alias("rank"))

    def kept(self) -> int:
        return math.floor(self.keep * self.slots + 1e-9)

    def estimate(self, state: DataFrame, by: Sequence[str]) -> DataFrame:
        if self.keep >= 1:
            n = ALL_REGISTERS * self.slots * F.pow(F.lit(2.0), F.sum("rank") / float(self.slots))
            return state.groupBy(*by).agg(F.when(F.count("*") > 0, n).otherwise(0.0).alias("estimate"))
        # a histogram of at most 62 ranks per group instead of sorting registers; empty ones come first
        held = state.groupBy(*by, "rank").agg(F.count("*").alias("n"))
        order = Window.partitionBy(*by).orderBy(F.col("rank").desc()).rowsBetween(Window.unboundedPreceding, -1)
        upto = self.slots - F.coalesce(F.sum("n").over(order), F.lit(0))  # registers of this rank or less
        counted = held.withColumn("taken", F.greatest(F.lit(0), F.least(F.col("n"), self.kept() - (upto - F.col("n")))))
        n = SMALLER_REGISTERS * self.kept() * F.pow(F.lit(2.0), F.sum(F.col("rank") * F.col("taken")) / float(self.kept()))
        return counted.groupBy(*by).agg(F.when(F.count("*") > 0, n).otherwise(0.0).alias("estimate"))
