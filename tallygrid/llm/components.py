"""Connected components of an edge table, with joins and aggregates only.

Alternates two star steps (link every larger neighbour to a node's least one,
then every smaller neighbour and the node itself) until the edges stop
changing; each round is a written table, so a lost executor costs one task.
Least neighbours are combined before the shuffle, and a node with very many
neighbours is one side of a plain equi-join, which AQE splits.  A table of a
checked small size is one partition, and a round then needs no shuffle at all.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tallygrid.llm.shared import materialize

#: Edges (16 bytes each) that one task handles without any exchange; more are dealt by node.
SMALL = 200_000


Gather = Callable[[DataFrame], DataFrame]


def _signature(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def _large_star(edges: DataFrame, gather: Gather) -> DataFrame:
    both = gather(edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))))
    least = both.groupBy("u").agg(F.min("v").alias("least")).select("u", F.least("u", "least").alias("least"))
    return both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("least").alias("v")).distinct()


def _small_star(edges: DataFrame, gather: Gather) -> DataFrame:
    least = edges.groupBy("u").agg(F.min("v").alias("least"))
    moved = edges.join(least, "u").where("v <> least").select(F.col("v").alias("u"), F.col("least").alias("v"))
    return gather(moved.unionByName(least.select("u", F.col("least").alias("v")))).distinct()


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(u, v): every node of ``edges`` (columns u, v) but each component's least one, with that least node."""
    edges = materialize(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    few = edges.count() <= SMALL  # stars only get fewer
    gather: Gather = (lambda df: df.coalesce(1)) if few else (lambda df: df)
    seen = _signature(edges)
    for _ in range(most_rounds):
        if not seen[0]:
            return edges
        edges = materialize(_small_star(_large_star(gather(edges), gather), gather), "edges")
        now = _signature(edges)
        if now == seen:
            return edges
        seen = now
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")
