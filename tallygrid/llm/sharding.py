"""Balanced contiguous shards from global byte prefix sums (native).

Rows are range-partitioned by doc_id once; each partition's total of bytes and
rows is one small row, the running sum of those totals gives each partition's
offset, and a window inside the partition gives each row's own offset.  A row
belongs to the shard whose equal byte target its middle byte falls in, so
shards are contiguous in doc_id order and differ by at most about one document.

Law: ``bytes``.  Defined results: null text has size 1 and the crc of the empty
text; null doc_ids come first; ties of doc_id are ordered by crc, size, then
place in the input; a text of any length counts whole, and one larger than a
shard's part leaves shards beside it empty; further columns are not looked at,
whatever their names; an empty table gives an empty result.  Equal texts are
not kept together: they lie where their doc_id puts them; ``shard_groups`` tells
of each group of equal texts over how many shards it lies.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tallygrid.llm.shared import materialize, plain_text

ORDER = ("doc_id", "text_crc32", "size", "ord")


def shard_rows(docs: DataFrame) -> DataFrame:
    text = plain_text()
    return docs.select(
        "doc_id",
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.monotonically_increasing_id().alias("ord"),
    )


def balanced_shards(docs: DataFrame, shards: int = 16) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard (null) per document."""
    # two tables: the text is read once (range partitioning samples its input),
    # and the partition number a row got does not change afterwards
    rows = materialize(shard_rows(docs), "shard-rows")
    ranged = materialize(
        rows.repartitionByRange(*ORDER).withColumn("part", F.spark_partition_id()), "shard-ranges"
    )
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    totals = ranged.groupBy("part").agg(F.sum("size").alias("b"), F.count("*").alias("r"))
    everything = Window.partitionBy()
    offsets = totals.select(
        "part",
        F.coalesce(F.sum("b").over(before), F.lit(0)).alias("byte0"),
        F.coalesce(F.sum("r").over(before), F.lit(0)).alias("row0"),
        F.sum("b").over(everything).alias("total"),
    )
    inside = Window.partitionBy("part").orderBy(*ORDER)
    placed = (
        ranged.withColumns(
            {
                "upto": F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)),
                "nth": F.row_number().over(inside) - 1,
            }
        )
        .join(offsets, "part")
        .select(
            "doc_id",
            "size",
            "text_crc32",
            F.expr(f"((2 * (byte0 + upto) - size) * {shards}) div (2 * total)").cast("int").alias("shard"),
            (F.col("row0") + F.col("nth")).alias("place"),
        )
    )
    # written, as both the first places and the rows need it; the first place of each shard: one row per shard
    placed = materialize(placed, "shard-places")
    firsts = placed.groupBy("shard").agg(F.min("place").alias("first"))
    return placed.join(firsts, "shard").select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("bytes").alias("law"),
        "shard",
        (F.col("place") - F.col("first")).cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )


def shard_groups(sharded: DataFrame) -> DataFrame:
    """(text_crc32, size, docs, shards) of each group of equal texts with more than one document; ``sharded`` of ``balanced_shards``."""
    return sharded.groupBy("text_crc32", "size").agg(F.count("*").alias("docs"), F.countDistinct("shard").alias("shards")).where("docs > 1")
