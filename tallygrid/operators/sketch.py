"""The contract all estimators share.

A method says how a row updates a slot (``updates``), how states fold
(``fold``: associative, commutative, and for most methods idempotent), and how
a folded state gives an estimate (``estimate``).  Building, merging and rolling
up are then the same for all: fold.  Empty slots have no row; estimators add
them back.  A state's method carries all parameters and hash coefficients, and
states of different methods refuse to merge.
"""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tallygrid.functions.hashing import Linear, canonical_id, limb_hash, linear_hash
from tallygrid.sources.scratch import written


#: Columns of states.
RESERVED = frozenset("copy word bits slot h rank top level trail kept estimate ones n run f".split())


def hashed(method: Method, e: Column, f: Column | None) -> list[Column]:
    """Values of the method's few hash functions."""
    known = method.hashes()
    return [linear_hash(e, h) for h in known] if f is None else [limb_hash(e, f[k]) for k in range(len(known))]


class Method:
    """Base of the estimators; subclasses are frozen dataclasses."""

    id_how: str = "xx64"

    def hashes(self) -> list[Linear]:
        """The hash functions, in order: all that a run's seed decides."""
        raise NotImplementedError

    def updates(self, rows: DataFrame, e: Column, by: Sequence[str], f: Column | None = None) -> DataFrame:
        """``by``, slot columns and payload of each row's update; ``f``: coefficients of the hashes from a column, for many runs at once."""
        raise NotImplementedError

    def prefilter(self, n: float) -> Column | None:
        """A condition that the updates of a sample meet, if about ``n`` ids are counted; to be proved afterwards."""
        return None

    def proved(self, updates: DataFrame) -> bool:
        """Whether updates that met a condition hold the whole sample."""
        return True

    def narrowed(self, rows: DataFrame, e: Column, by: Sequence[str]) -> DataFrame:
        """The updates that can matter to the folded state.

        Samples of an ungrouped stream drop most rows below the exchange: a
        register sketch tells about how many ids there are (one scan), the rows
        that meet the condition for so many are written once each (another), and
        are proved to hold the sample, or the condition is loosened.
        """
        everything = self.updates(rows, e, by)
        if by or self.prefilter(float(1 << 60)) is None:
            return everything
        from tallygrid.operators.registers import TrailRegisters

        probe = TrailRegisters(256, seed=self.seed + 1)
        n = probe.estimate(probe.fold(probe.updates(rows, e, ()), ()), ()).first()["estimate"]
        while (met := self.prefilter(n)) is not None:
            few = written(everything.where(met).dropDuplicates(), "sample")
            if self.proved(few):
                return few
            n /= 4
        return everything

    def fold(self, states: DataFrame, by: Sequence[str]) -> DataFrame:
        raise NotImplementedError

    def estimate(self, state: DataFrame, by: Sequence[str]) -> DataFrame:
        """``by`` and estimate, one row per group; without ``by`` always one row."""
        raise NotImplementedError

    def describe(self) -> str:
        return json.dumps({"method": type(self).__name__, **asdict(self)}, sort_keys=True)


@dataclass(frozen=True)
class Sketch:
    """A state table with its group columns and its method."""

    state: DataFrame
    by: tuple[str, ...]
    method: Method

    def merge(self, *others: Sketch) -> Sketch:
        """The sketch of all rows of all parts, equal to one built directly."""
        state = self.state
        for other in others:
            if other.method != self.method or other.by != self.by:
                raise ValueError(f"cannot merge {other.method} by {other.by} into {self.method} by {self.by}")
            state = state.unionByName(other.state)
        return Sketch(self.method.fold(state, self.by), self.by, self.method)

    def roll_up(self, by: Sequence[str], columns: dict[str, Column] | None = None) -> Sketch:
        """The sketch of coarser groups; ``columns`` says how to make them."""
        state = self.state.withColumns(columns) if columns else self.state
        return Sketch(self.method.fold(state, tuple(by)), tuple(by), self.method)

    def estimate(self) -> DataFrame:
        return self.method.estimate(self.state, self.by)

    def save(self, path: str, partition_by: Sequence[str] = ()) -> None:
        self.state.sparkSession.createDataFrame([(self.method.describe(), list(self.by))], "method string, by array<string>").coalesce(
            1
        ).write.mode("overwrite").json(f"{path}/meta")
        self.state.write.mode("overwrite").partitionBy(*partition_by).parquet(f"{path}/state")


def load(spark: SparkSession, path: str, method: Method) -> Sketch:
    """A saved sketch, refused unless it was made by ``method``."""
    meta = spark.read.json(f"{path}/meta").first()
    if meta["method"] != method.describe():
        raise ValueError(f"{path} holds {meta['method']}")
    return Sketch(spark.read.parquet(f"{path}/state"), tuple(meta["by"] or ()), method)


def sketch(df: DataFrame, ids: str | Sequence[str], method: Method, by: Sequence[str] = ()) -> Sketch:
    """Build: one scan of the id and group columns; null ids do not count."""
    ids = [ids] if isinstance(ids, str) else list(ids)
    if taken := RESERVED.intersection(c.lower() for c in by):
        raise ValueError(f"group columns may not be named {sorted(taken)}: states have columns of these names")
    rows = df.select(*by, canonical_id(*ids, how=method.id_how).alias("_e")).where("_e IS NOT NULL")
    return Sketch(method.fold(method.narrowed(rows, F.col("_e"), by), by), tuple(by), method)


def distinct_estimate(df: DataFrame, ids: str | Sequence[str], method: Method, by: Sequence[str] = ()) -> DataFrame:
    return sketch(df, ids, method, by).estimate()

