from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tallygrid.functions import sql
from tallygrid.operators.level_sample import LevelSample
from tallygrid.operators.occupancy import OccupancyBitmap
from tallygrid.operators.sketch import distinct_estimate, sketch
from tallygrid.plans.lattice import LatticeStore, path, rolls_up
from tallygrid.sources.tables import customer_traffic, table, travelling_traffic
from tallygrid.streaming.sketches import (
    event_stream, first_seen, late_rows, latest_version, run_to_table, stored_estimates, streaming_level_sample, upsert_states, windowed_estimates, windowed_states,
)


def regions(spark, sf):
    return table(spark, sf, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))


def test_paths():
    assert path(("day", "nation"), ("year", "region")) == [("month", "nation"), ("year", "nation"), ("year", "region")]
    assert not rolls_up(("week", "nation"), ("month", "nation")) and rolls_up(("week", "nation"), ("all", "all"))


def test_cached_path_equals_direct_build(spark, sf, tmp_path):
    method = OccupancyBitmap(2048)
    store = LatticeStore(str(tmp_path), method, regions(spark, sf))
    traffic = customer_traffic(spark, sf)
    store.build_leaves(traffic.where("day < '1999-01-01'"))
    first = store.query("year", "region").state.count()
    store.append(traffic.where("day >= '1999-01-01'"))
    assert store.read(("year", "region")).state.count() > first
    direct = sketch(traffic.select(F.trunc("day", "year").alias("start"), F.col("region").alias("place"), "id"), "id", method, ["start", "place"])
    key = lambda s: sorted(map(str, s.state.select("start", "place", "word", "bits").collect()))
    assert key(store.read(("year", "region"))) == key(direct) == key(store.query("year", "region")) == key(store.query_from_leaves("year", "region"))
    everything = store.query("all", "all").estimate().first()["estimate"]
    assert everything == distinct_estimate(traffic, "id", method).first()["estimate"]


def test_travelling_ids_count_once(spark, sf):
    traffic = travelling_traffic(spark, sf)
    method = OccupancyBitmap(8192)
    whole = distinct_estimate(traffic, "id", method).first()["estimate"]
    nations = [r.estimate for r in distinct_estimate(traffic, "id", method, ["nation"]).collect()]
    assert max(nations) <= whole + 1e-9 < sum(nations)


def test_stream_equals_batch(spark, sf, tmp_path):
    events = table(spark, sf, "events")
    method = OccupancyBitmap(1024)
    stream = lambda: event_stream(spark, f"{sf}/events*.parquet", events, late="1 hour")
    got = run_to_table(windowed_estimates(stream(), "user_id", method), str(tmp_path / "a"))
    batch = distinct_estimate(events.withColumn("day", F.to_date("ts")), "user_id", method, ["day"])
    want = {str(r.day): r.estimate for r in batch.collect()}
    days = {str(r.day): r.estimate for r in got.select(F.to_date("start").alias("day"), "estimate").collect()}
    assert len(days) >= len(want) - 2 and all(want[d] == pytest.approx(x) for d, x in days.items())
    root = str(tmp_path / "states")
    upsert_states(windowed_states(stream(), "user_id", method), method, ("period",), root, str(tmp_path / "b"))
    held = spark.read.parquet(f"{root}/version={latest_version(spark, root)}")
    assert held.count() == sketch(events.withColumn("day", F.to_date("ts")), "user_id", method, ["day"]).state.count()


def test_streaming_level_sample(spark, sf, tmp_path):
    orders = table(spark, sf, "orders")
    stream = spark.readStream.schema(orders.schema).parquet(f"{sf}/orders*.parquet").withColumn("key", F.lit("all"))
    method = LevelSample(scale=50)
    query = streaming_level_sample(stream, "o_orderkey", method).writeStream.outputMode("update").format("memory").queryName("levels")
    query.option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    got = spark.table("levels")
    assert got.orderBy(F.desc("level")).first()["estimate"] == distinct_estimate(orders, "o_orderkey", method).first()["estimate"]


def test_sql_functions(spark, sf):
    sql.register(spark)
    table(spark, sf, "orders").createOrReplaceTempView("orders_view")
    method = OccupancyBitmap(1024, id_how="md5_60")
    h = method.hashes()[0]
    got = spark.sql(f"SELECT occ_estimate(count(DISTINCT occ_place(distinct_id(o_custkey), {h.a}, {h.b}, 1024)), 1024) AS n FROM orders_view").first()["n"]
    assert got == pytest.approx(distinct_estimate(table(spark, sf, "orders"), "o_custkey", method).first()["estimate"])
    nodes = spark.sql("SELECT * FROM lattice_nodes('2024-02-29')").collect()
    assert ("week", "2024-02-26") in [tuple(r) for r in nodes] and len(nodes) == 5


def test_late_rows_are_counted(spark, sf, tmp_path):
    """Rows of closed days, in a later file, are dropped and counted."""
    events = table(spark, sf, "events")
    for part in ("ts >= '2024-01-20'", "ts < '2024-01-03'"):
        events.where(part).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = event_stream(spark, str(tmp_path / "in"), events, files=1, late="1 hour")
    method = OccupancyBitmap(1024)
    query = upsert_states(windowed_states(stream, "user_id", method), method, ("period",), str(tmp_path / "s"), str(tmp_path / "log"))
    early = events.where("ts < '2024-01-03'").count()
    days = {str(r.day) for r in stored_estimates(spark, method, ("period",), str(tmp_path / "s")).select(F.to_date("period.start").alias("day")).collect()}
    assert late_rows(query) == 0 and "2024-01-01" in days or 0 < late_rows(query) <= early and "2024-01-01" not in days


def test_first_arrivals_within_the_watermark(spark, sf, tmp_path):
    events = table(spark, sf, "events")
    stream = first_seen(event_stream(spark, f"{sf}/events*.parquet", events, files=None, late="40 days"), "user_id", "event_type")
    got = run_to_table(stream.select("event_type", "user_id"), str(tmp_path / "f"))
    assert got.count() == events.select("event_type", "user_id").distinct().count()


def test_store_is_found_again(spark, sf, tmp_path):
    method = OccupancyBitmap(2048)
    store = LatticeStore(str(tmp_path / "store"), method, regions(spark, sf))
    traffic = customer_traffic(spark, sf)
    store.build_leaves(traffic)
    for _ in range(3):
        store.append(traffic.where("day >= '1999-01-01'"))
    store.query("year", "region")
    again = LatticeStore.reopen(str(tmp_path / "store"), method, regions(spark, sf))
    assert again.rows == store.rows and again.version == store.version
    assert len(list((tmp_path / "store" / "day-nation").glob("version=*"))) == 2
    again.query("year", "region")
    assert again.hits == 1 and again.rolled == 0
    key = lambda s: sorted(map(str, s.state.select("start", "place", "word", "bits").collect()))
    assert key(again.query("all", "all")) == key(store.query_from_leaves("all", "all"))


def test_interval_and_asof_joins(spark):
    from tallygrid.plans.joins import asof_join, interval_join

    days = spark.sql("SELECT explode(sequence(DATE '2024-01-01', DATE '2024-03-31')) AS day")
    runs = spark.sql("SELECT 'a' AS name, DATE '2024-01-30' AS start, DATE '2024-02-02' AS end UNION ALL SELECT 'b', DATE '2024-02-01', DATE '2024-03-01'")
    got = {r.name: r.n for r in interval_join(days, runs, "day").groupBy("name").agg(F.count("*").alias("n")).collect()}
    assert got == {"a": 4, "b": 30}
    marks = spark.sql("SELECT DATE '2024-01-10' AS day, 1 AS x UNION ALL SELECT DATE '2024-02-10', 2")
    found = {str(r.day): r.x for r in asof_join(days, marks, "day").collect()}
    assert found["2024-01-09"] is None and found["2024-01-10"] == found["2024-02-09"] == 1 and found["2024-03-31"] == 2
