"""Helpers shared by the training-data operators.

``materialize`` cuts lineage with a Parquet table in the folder that the
cluster names in ``spark.checkpoint.dir``: executors and driver all see it, a
lost executor loses nothing, and a later stage re-reads columns, not rows.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space of the operators' contracts, as a regular-expression class.
SPACE = r"[\x20\x09-\x0D]+"
NOT_SPACE = r"[^\x20\x09-\x0D]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all machines share; a temporary one only where none is named and the master is local."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    jsc = spark.sparkContext._jsc.sc()
    held = jsc.getCheckpointDir()
    if held.isEmpty():
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tallygrid-"))
        held = jsc.getCheckpointDir()
    return held.get().rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    """Delete a path of the shared folder, whatever store it lies in."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def _remove_at_exit(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is not None:
        remove(spark, path)


def fresh_path(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder, removed when the driver ends."""
    path = f"{shared_dir(spark)}/tallygrid-{label}-{uuid.uuid4().hex}"
    atexit.register(_remove_at_exit, spark, path)
    return path


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back."""
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Bits of the filter that ``only_maybe`` broadcasts: at most 2^19 rows of 16 bytes.
FILTER_BITS = 1 << 25


def marked(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """``rows`` with _maybe: false where ``key`` is surely not among those of ``keys``."""
    place = F.pmod(F.xxhash64(key), F.lit(FILTER_BITS).cast("long"))
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("_place") % 64).cast("int"))
    words = keys.select(place.alias("_place")).groupBy(F.expr("_place div 64").alias("_word")).agg(F.bit_or(bit).alias("_bits"))
    placed = rows.withColumn("_place", place).withColumn("_word", F.expr("_place div 64"))
    maybe = F.coalesce(F.col("_bits").bitwiseAND(bit) != 0, F.lit(False))
    return placed.join(F.broadcast(words), "_word", "left").withColumn("_maybe", maybe).select(*rows.columns, "_maybe")


def only_maybe(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """``rows`` whose ``key`` may be among those of ``keys``, a written table: a filter of fixed size before a join that shuffles."""
    return marked(rows, keys, key).where("_maybe").select(*rows.columns)


def without_keys(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """``rows`` whose ``key`` is not among those of ``keys``; both are written tables, and a key of ``rows`` has one row.

    What the filter lets through goes by its keys alone; whole rows are shuffled only where it was wrong.
    """
    told = marked(rows, keys, key)
    spared = materialize(told.where("_maybe").select(key).join(keys.select(key), key, "left_anti"), "spared")
    doubtful = only_maybe(told.where("_maybe"), spared, key).join(spared, key, "left_semi")
    return told.where(~F.col("_maybe") | F.col(key).isNull()).unionByName(doubtful).select(*rows.columns)


def free_name(docs: DataFrame, name: str) -> str:
    """A column name that ``docs`` does not have."""
    taken = {c.lower() for c in docs.columns}
    while name in taken:
        name = f"_{name}"
    return name


def with_row_tags(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` written with a number per row, and that column's name: repeated rows can be told apart, also after a task is run anew."""
    tag = free_name(docs, "row_tag")
    return materialize(docs.withColumn(tag, F.monotonically_increasing_id()), "tagged"), tag


def plain_text(text: str | Column = "text") -> Column:
    """The text, null as empty."""
    return F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
