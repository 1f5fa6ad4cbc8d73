"""Tables and folders that a query makes for itself, where every machine sees them.

They lie in the folder that the cluster names in ``spark.checkpoint.dir``; where
none is named, only a local master may use a folder of the driver's own.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession


def scratch_root(spark: SparkSession) -> str:
    if named := spark.conf.get("spark.checkpoint.dir", None):
        return named.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isEmpty():
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="tallygrid-"))
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
    return held.get().rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    """Delete a path, whatever store it lies in."""
    if spark.sparkContext._jsc is not None:
        target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def scratch(spark: SparkSession, label: str) -> str:
    """A new path, removed when the driver ends."""
    path = f"{scratch_root(spark)}/tallygrid-{label}-{uuid.uuid4().hex}"
    atexit.register(remove, spark, path)
    return path


def written(df: DataFrame, label: str, by: Sequence[str] = ()) -> DataFrame:
    """``df`` as a table that is read again: its lineage ends here, and what follows reads it as often as it likes, or one folder of ``by``."""
    path = scratch(df.sparkSession, label)
    df.write.partitionBy(*by).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
