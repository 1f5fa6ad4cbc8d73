"""The given tables, and the visitor streams derived from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = (
    "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
).split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in NAMES:
        raise ValueError(f"unknown table {name}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def day(column: str) -> Column:
    return F.col(column).cast("date")


def visitors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(ts, day, id, event_type): who was seen when."""
    return table(spark, sf_dir, "events").select("ts", day("ts").alias("day"), F.col("user_id").alias("id"), "event_type")


def customer_traffic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(day, nation, region, id): a customer's orders, in the customer's own place."""
    places = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return table(spark, sf_dir, "orders").join(places, F.col("o_custkey") == F.col("c_custkey")).select(
        day("o_orderdate").alias("day"),
        F.col("n_nationkey").alias("nation"),
        F.col("n_regionkey").alias("region"),
        F.col("o_custkey").alias("id"),
    )


def travelling_traffic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(day, nation, region, id): an order's lines, in each supplier's place: one id is in many places."""
    places = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return table(spark, sf_dir, "lineitem").join(places, F.col("l_suppkey") == F.col("s_suppkey")).select(
        day("l_shipdate").alias("day"),
        F.col("n_nationkey").alias("nation"),
        F.col("n_regionkey").alias("region"),
        F.col("l_orderkey").alias("id"),
    )


def paper_size(spark: SparkSession, n: int = 1_925_423) -> DataFrame:
    """Synthetic ids in the number of the published experiment: not a given table."""
    return spark.range(n)
