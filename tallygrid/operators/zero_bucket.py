"""Zero-bucket ratio: in how many copies does some id hash to bucket 0 of R = 2^j."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.functions.hashing import Linear, family, spread, trailing_zeros
from tallygrid.operators.sketch import Method


@dataclass(frozen=True)
class ZeroBucketRatio(Method):
    """A copy's longest run of trailing zeros is j or more iff an id fell in its bucket 0 of 2^j.

    One more hash, the companion, gives the rough count by its longest run.  R
    is the power of two nearest to ``room`` times that (between twice and
    fifty times the ids) at which some but not all copies are hit, the larger of two as near.
    """

    copies: int = 32
    room: int = 2
    seed: int = 1
    id_how: str = "xx64"

    def hashes(self) -> list[Linear]:
        return family(self.copies + 1, self.seed)

    def updates(self, rows: DataFrame, e: Column, by: Sequence[str], f: Column | None = None) -> DataFrame:
        return spread(rows, e, self.hashes() if f is None else f, by).select(*by, "slot", trailing_zeros(F.col("h")).alias("top"))

    def fold(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        return states.groupBy(*by, "slot").agg(F.max("top").alias("top"))

    def estimate(self, state: DataFrame, by: Sequence[str]) -> DataFrame:
        # the copies of a group are few; everything below is arithmetic on their array
        own = F.col("slot") < self.copies
        held = state.groupBy(*by).agg(F.collect_list(F.when(own, F.col("top"))).alias("tops"), F.max(F.when(~own, F.col("top"))).alias("mid"))
        wanted = F.ceil(F.col("mid") + F.log2(F.lit(float(self.room)))).cast("int")
        hit = lambda j: F.size(F.filter("tops", lambda x: x >= j))
        every = F.transform(
            F.sequence(F.lit(1), F.lit(61)),
            lambda j: F.struct(F.abs(j - wanted).alias("far"), (-j).alias("minus"), j.alias("j"), hit(j).alias("hit")),
        )
        usable = F.filter(every, lambda x: (x["hit"] > 0) & (x["hit"] < self.copies))
        best = held.select(*by, F.array_min(usable).alias("x"), "mid")
        ratio = F.col("x.hit") / float(self.copies)
        n = F.ln(1 - ratio) / F.ln(1 - F.pow(F.lit(2.0), -F.col("x.j")))
        return best.select(*by, F.coalesce(n, F.pow(F.lit(2.0), F.col("mid")), F.lit(0.0)).alias("estimate"))
