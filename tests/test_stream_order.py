"""Daily counts of a stream do not depend on the order of the files."""

from __future__ import annotations

import time

from tallygrid import experiments


def test_files_out_of_time_order(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    for part in ("ts >= '2024-01-15'", "ts < '2024-01-15'"):  # the later days come first
        events.where(part).coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
        time.sleep(1.1)
    want = sorted(map(tuple, experiments.stream_daily(spark, sf).collect()))
    got = sorted(map(tuple, experiments.stream_daily(spark, str(tmp_path)).collect()))
    assert len(want) > 20 and got == want
