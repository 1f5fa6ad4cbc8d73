"""Streams: the same states, kept by Structured Streaming.

Bits, maxima and minima tolerate replays, so a sink that ors new words into
old ones is exactly-once whatever is delivered twice.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tallygrid.functions.hashing import bucket, canonical_id, family, linear_hash, trailing_zeros
from tallygrid.operators.level_sample import LevelSample
from tallygrid.operators.occupancy import OccupancyBitmap, occupancy_estimate
from tallygrid.operators.sketch import Method


def event_stream(spark: SparkSession, path: str, like: DataFrame, time: str = "ts", files: int | None = 1, late: str = "1 day") -> DataFrame:
    """Parquet files as a stream with a watermark; ``files`` a trigger (None: all there are); timestamps without zone are read in the session's (UTC)."""
    reader = spark.readStream.schema(like.schema)
    stream = (reader if files is None else reader.option("maxFilesPerTrigger", files)).parquet(path)
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def windowed_states(stream: DataFrame, id_column: str, method: Method, length: str = "1 day", slide: str | None = None, time: str = "ts") -> DataFrame:
    """States per window (tumbling, or sliding by ``slide``), folded as rows arrive."""
    period = F.window(time, length, slide or length).alias("period")
    rows = stream.select(period, canonical_id(id_column, how=method.id_how).alias("_e")).where("_e IS NOT NULL")
    return method.fold(method.updates(rows, F.col("_e"), ("period",)), ("period",))


def windowed_estimates(stream: DataFrame, id_column: str, method: OccupancyBitmap, length: str = "1 day", slide: str | None = None) -> DataFrame:
    """Closed windows with their estimates (append mode: the second aggregate follows the first's watermark)."""
    states = windowed_states(stream, id_column, method, length, slide)
    ones = states.groupBy("period").agg(F.sum(F.bit_count("bits")).alias("ones"))
    return ones.select(F.col("period.start").alias("start"), "ones", occupancy_estimate(method.m, F.col("ones")).alias("estimate"))


def session_estimates(stream: DataFrame, id_column: str, key: str, method: OccupancyBitmap, gap: str, time: str = "ts") -> DataFrame:
    """Estimated distinct ids per activity session of ``key``: (key, start, end, ones, estimate).

    Sessions merge as rows arrive, so their state is the set of buckets hit, which any merge keeps.
    """
    rows = stream.select(key, time, canonical_id(id_column, how=method.id_how).alias("_e")).where("_e IS NOT NULL")
    place = bucket(linear_hash(F.col("_e"), method.hashes()[0]), method.m)
    held = rows.groupBy(key, F.session_window(time, gap).alias("period")).agg(F.size(F.collect_set(place)).alias("ones"))
    return held.select(key, "period.start", "period.end", "ones", occupancy_estimate(method.m, F.col("ones")).alias("estimate"))


def first_seen(stream: DataFrame, id_column: str, key: str) -> DataFrame:
    """A row per id and ``key`` value within the watermark's reach, the first to arrive."""
    return stream.dropDuplicatesWithinWatermark([key, id_column])


def run_to_table(df: DataFrame, root: str) -> DataFrame:
    """Everything available now, appended to Parquet files below ``root``; what a lost executor wrote is not in the sink's log."""
    query = df.writeStream.outputMode("append").format("parquet").option("path", f"{root}/table").option("checkpointLocation", f"{root}/log")
    query.trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{root}/table")


def late_rows(query: StreamingQuery) -> int:
    """Rows that came after the watermark had closed their window, over the progress that the query still remembers."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def upsert_states(stream_states: DataFrame, method: Method, by: tuple[str, ...], root: str, checkpoint: str) -> StreamingQuery:
    """Fold each batch's states into the stored ones: versions, so that a reader never sees half a table; the finished query."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        new = batch
        if batch_id > 0 and (old := latest_version(spark, root, batch_id)) is not None:
            new = method.fold(spark.read.parquet(f"{root}/version={old}").unionByName(batch), by)
        new.write.mode("overwrite").parquet(f"{root}/version={batch_id}")

    query = stream_states.writeStream.outputMode("update").foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def stored_estimates(spark: SparkSession, method: Method, by: tuple[str, ...], root: str) -> DataFrame:
    """The estimates of all windows in the latest version, open ones too."""
    return method.estimate(spark.read.parquet(f"{root}/version={latest_version(spark, root)}"), by)


def latest_version(spark: SparkSession, root: str, before: int | None = None) -> int | None:
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(root)
    files = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not files.exists(path):
        return None
    names = [x.getPath().getName() for x in files.listStatus(path)]
    found = [int(x.split("=")[1]) for x in names if x.startswith("version=") and (before is None or int(x.split("=")[1]) < before)]
    return max(found, default=None)


def streaming_level_sample(stream: DataFrame, id_column: str, method: LevelSample, key: str = "key") -> DataFrame:
    """The one fold that built-ins cannot keep: per key the level and at most ``most`` ids, purged on overflow."""
    most = method.most

    def update(k: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        level, kept = (state.get[0], dict(zip(state.get[1], state.get[2]))) if state.exists else (0, {})
        for frame in frames:
            kept.update((e, t) for e, t in zip(frame["e"].tolist(), frame["trail"].tolist()) if t >= level)
            while len(kept) > most:
                level += 1
                kept = {e: t for e, t in kept.items() if t >= level}
        state.update((level, list(kept), list(kept.values())))
        yield pd.DataFrame({"key": [k[0]], "level": [level], "n": [len(kept)], "estimate": [float(len(kept) * 2**level)]})

    h, _ = family(2, method.seed)
    rows = stream.select(F.col(key).cast("string").alias("key"), canonical_id(id_column, how=method.id_how).alias("e")).where("e IS NOT NULL")
    keyed = rows.withColumn("trail", trailing_zeros(linear_hash(F.col("e"), h)))
    return keyed.groupBy("key").applyInPandasWithState(
        update, "key string, level int, n long, estimate double", "level int, ids array<long>, trails array<int>", "update", GroupStateTimeout.NoTimeout
    )
