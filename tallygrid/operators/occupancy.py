"""Occupancy bitmap: one hash, m buckets, the share of empty ones."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tallygrid.functions.hashing import WORD_BITS, Linear, bucket, family, linear_hash, one_bit, spread
from tallygrid.operators.sketch import Method, hashed


def occupancy_estimate(m: int, ones: Column) -> Column:
    """-m ln(empty share); with no empty bucket, half a bucket counts as empty."""
    empty = F.lit(float(m)) - ones
    return -float(m) * F.ln(F.greatest(empty, F.lit(0.5)) / float(m))


@dataclass(frozen=True)
class OccupancyBitmap(Method):
    """``images`` > 1 averages that many bitmaps of m buckets each, with a hash each."""

    m: int
    images: int = 1
    seed: int = 1
    id_how: str = "xx64"
    weak: bool = False

    def hashes(self) -> list[Linear]:
        return family(self.images, self.seed, self.weak)

    def updates(self, rows: DataFrame, e: Column, by: Sequence[str], f: Column | None = None) -> DataFrame:
        if self.images == 1:
            placed = rows.select(*by, F.lit(0).alias("copy"), bucket(hashed(self, e, f)[0], self.m).alias("_p"))
        else:
            placed = spread(rows, e, self.hashes() if f is None else f, by).select(*by, F.col("slot").alias("copy"), bucket(F.col("h"), self.m).alias("_p"))
        word = F.expr(f"_p div {WORD_BITS}")
        return placed.select(*by, "copy", word.alias("word"), one_bit(F.col("_p") % WORD_BITS).alias("bits"))

    def fold(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        return states.groupBy(*by, "copy", "word").agg(F.bit_or("bits").alias("bits"))

    def estimate(self, state: DataFrame, by: Sequence[str]) -> DataFrame:
        ones = state.groupBy(*by, "copy").agg(F.sum(F.bit_count("bits")).alias("ones"))
        one = ones.select(*by, "ones", occupancy_estimate(self.m, F.col("ones")).alias("n"))
        return one.groupBy(*by).agg(
            (F.coalesce(F.sum("n"), F.lit(0.0)) / self.images).alias("estimate"),
            F.coalesce(F.max("ones"), F.lit(0)).cast("long").alias("ones"),
            F.coalesce(F.max("ones") >= self.m, F.lit(False)).alias("saturated"),
        )

    def halved(self, state: DataFrame, by: Sequence[str]) -> tuple[OccupancyBitmap, DataFrame]:
        """The bitmap of m / 2 buckets that the same ids would have filled; m must be even."""
        if self.m % 2:
            raise ValueError("only an even number of buckets can be halved")
        half = OccupancyBitmap(self.m // 2, self.images, self.seed, self.id_how, self.weak)
        bit = state.select(*by, "copy", "word", "bits", F.explode(F.sequence(F.lit(0), F.lit(WORD_BITS - 1))).alias("bit")).where(
            F.expr("(bits & shiftleft(1L, bit)) <> 0")
        )
        p = bit.select(*by, "copy", ((F.col("word") * WORD_BITS + F.col("bit")) % half.m).alias("p"))
        words = p.select(*by, "copy", F.expr(f"p div {WORD_BITS}").alias("word"), one_bit(F.col("p") % WORD_BITS).alias("bits"))
        return half, half.fold(words, by)


def chunks(state: DataFrame, by: Sequence[str]) -> DataFrame:
    """The storage form: binary chunks of 32,768 bits, from words already folded."""
    bits = state.select(*by, "copy", F.col("word"), "bits", F.explode(F.sequence(F.lit(0), F.lit(WORD_BITS - 1))).alias("bit")).where(
        F.expr("(bits & shiftleft(1L, bit)) <> 0")
    )
    place = bits.select(*by, "copy", (F.col("word") * WORD_BITS + F.col("bit") + 1).alias("p"))
    return place.groupBy(*by, "copy", F.bitmap_bucket_number("p").alias("chunk")).agg(
        F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bitmap")
    )


def merge_chunks(chunked: DataFrame, by: Sequence[str]) -> DataFrame:
    return chunked.groupBy(*by, "copy", "chunk").agg(F.bitmap_or_agg("bitmap").alias("bitmap"))


def estimate_chunks(chunked: DataFrame, by: Sequence[str], m: int) -> DataFrame:
    ones = chunked.groupBy(*by).agg(F.sum(F.bitmap_count("bitmap")).alias("ones"))
    return ones.select(*by, "ones", occupancy_estimate(m, F.col("ones")).alias("estimate"))


def last_seen(rows: DataFrame, e: Column, time: str, m: int, seed: int = 1) -> DataFrame:
    """Sliding window form: per bucket the last time it was hit (max folds like or)."""
    h = family(1, seed)[0]
    return rows.select(time, bucket(linear_hash(e, h), m).alias("p")).groupBy("p").agg(F.max(time).alias("seen"))


def window_estimate(seen: DataFrame, after: Column, m: int) -> DataFrame:
    """The ids seen later than ``after``, from the last-seen table."""
    return seen.where(F.col("seen") > after).agg(F.count("*").alias("ones")).select("ones", occupancy_estimate(m, F.col("ones")).alias("estimate"))


def net_buckets(rows: DataFrame, e: Column, delta: Column, m: int, by: Sequence[str] = (), seed: int = 1) -> DataFrame:
    """(by, p, net): buckets with the sum of arrivals (+1) and departures (-1); sums fold and merge like words, but replays count."""
    h = family(1, seed)[0]
    return rows.select(*by, bucket(linear_hash(e, h), m).alias("p"), delta.cast("long").alias("d")).groupBy(*by, "p").agg(F.sum("d").alias("net"))


def net_estimate(buckets: DataFrame, m: int, by: Sequence[str] = ()) -> DataFrame:
    """The ids that have arrived more often than they left, from buckets in which some remain."""
    ones = buckets.groupBy(*by).agg(F.count_if(F.col("net") > 0).alias("ones"))
    return ones.select(*by, "ones", occupancy_estimate(m, F.col("ones")).alias("estimate"))


def occupancy_error(m: int, n: float) -> float:
    """Theoretical standard error at n ids in m buckets."""
    rho = n / m
    return math.sqrt(m * (math.exp(rho) - rho - 1)) / n
