"""Registered queries of the distinct-count engine: every method, baseline, lattice form and measure."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tallygrid import experiments
from tallygrid.functions.hashing import canonical_id, mixing_hash, split_hash, trailing_zeros
from tallygrid.operators.exact import exact_distinct, exact_sorted
from tallygrid.operators.geometric import GeometricBitmap
from tallygrid.operators.interval import KMinSample, KthMinAveraged, MinImage
from tallygrid.operators.level_sample import LevelSample, predicate_estimate, rows_of_sampled_ids
from tallygrid.operators.multires import MultiresBitmap
from tallygrid.operators.occupancy import OccupancyBitmap, chunks, estimate_chunks, last_seen, merge_chunks, net_buckets, net_estimate, window_estimate
from tallygrid.operators.registers import MaxTrail, TrailRegisters
from tallygrid.operators.sampling import root_scale, row_sample, scale_up, singletons_doubletons
from tallygrid.operators.sketch import Method, distinct_estimate, sketch
from tallygrid.operators.zero_bucket import ZeroBucketRatio
from tallygrid.plans import planning
from tallygrid.plans.joins import asof_join, interval_join
from tallygrid.plans.lattice import LatticeStore, all_nodes, exact_lattice, intersection, sum_children, time_value
from tallygrid.sources.scratch import scratch
from tallygrid.sources.tables import customer_traffic, table, travelling_traffic, visitors

DIGITS = 4
#: Buckets of the registered bitmaps.
M_SMALL, M_MIDDLE, M_LARGE = 1_024, 4_096, 16_384


def shown(df: DataFrame, *by: str | Column) -> DataFrame:
    """Group columns and the rounded estimate."""
    return df.select(*by, F.round("estimate", DIGITS).alias("estimate"))


def text_day(c: str) -> Column:
    return F.col(c).cast("string").alias(c)


def known(c: str) -> Column:
    """A level's key, -1 where the level is ``all``."""
    return F.coalesce(F.col(c), F.lit(-1)).alias(c)


def told(method: Method) -> Method:
    """The method with the id that SQL elsewhere can compute; ``xx64`` is the faster default."""
    return replace(method, id_how="md5_60")


def simple(name: str, ids: str | list[str], method: Method, by: tuple[str, ...] = ()) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return shown(distinct_estimate(table(spark, sf_dir, name), ids, told(method), by), *by)

    return query


def exact_distinct_multi(spark, d):
    return exact_distinct(table(spark, d, "lineitem"), ["l_orderkey", "l_partkey", "l_suppkey"])


def exact_sorted_runs(spark, d):
    return exact_sorted(table(spark, d, "lineitem"), "l_orderkey")


def occupancy_by_day(spark, d):
    return shown(distinct_estimate(visitors(spark, d), "id", told(OccupancyBitmap(M_SMALL)), ["day"]), text_day("day"))


def occupancy_by_week(spark, d):
    rows = visitors(spark, d).withColumn("week", time_value("week", F.col("day")))
    return shown(distinct_estimate(rows, "id", told(OccupancyBitmap(M_SMALL)), ["week"]), text_day("week"))


def occupancy_by_month_region(spark, d):
    rows = customer_traffic(spark, d).withColumn("month", time_value("month", F.col("day")))
    return shown(distinct_estimate(rows, "id", told(OccupancyBitmap(M_MIDDLE)), ["month", "region"]), text_day("month"), "region")


def _month_region(spark, d) -> DataFrame:
    return customer_traffic(spark, d).withColumn("month", time_value("month", F.col("day")))


SETS = (("month", "region"), ("month",), ("region",), ())


def occupancy_grouping_sets(spark, d):
    out = all_nodes(_month_region(spark, d), "id", told(OccupancyBitmap(M_MIDDLE)), SETS, ["month", "region"])
    return shown(out, text_day("month"), known("region"))


def occupancy_merge_years(spark, d):
    rows = table(spark, d, "lineitem").withColumn("year", F.year("l_shipdate"))
    yearly = sketch(rows, "l_orderkey", told(OccupancyBitmap(M_LARGE)), ["year"])
    return shown(yearly.roll_up(()).estimate())


def occupancy_sliding_7d(spark, d):
    """Daily states, each put into the seven windows (named by their last day) that hold the day."""
    daily = sketch(visitors(spark, d), "id", told(OccupancyBitmap(M_SMALL)), ["day"])
    days = daily.state.select("day").distinct()
    spread = daily.state.withColumn("last", F.explode(F.sequence("day", F.date_add("day", 6))))
    known = spread.join(F.broadcast(days.withColumnRenamed("day", "last")), "last", "left_semi")  # one row a day
    method = daily.method
    return shown(method.estimate(method.fold(known, ["last"]), ["last"]), text_day("last"))


def occupancy_sliding_last_seen(spark, d):
    rows = visitors(spark, d)
    seen = last_seen(rows.withColumn("_e", canonical_id("id")), F.col("_e"), "day", M_SMALL)
    return shown(window_estimate(seen, F.date_sub(F.lit("2024-01-30").cast("date"), 7), M_SMALL))


def occupancy_chunk_layout(spark, d):
    state = sketch(table(spark, d, "lineitem"), "l_partkey", told(OccupancyBitmap(M_LARGE))).state
    return shown(estimate_chunks(merge_chunks(chunks(state, ()), ()), (), M_LARGE))


def occupancy_folded(spark, d):
    built = sketch(table(spark, d, "lineitem"), "l_orderkey", told(OccupancyBitmap(2 * M_LARGE)))
    half, state = built.method.halved(built.state, ())
    return shown(half.estimate(state, ()))


def occupancy_net(spark, d):
    """Customers with an order that is not finished: finished ones are taken out again."""
    rows = table(spark, d, "orders").where("o_custkey IS NOT NULL").withColumn("_e", canonical_id("o_custkey"))
    done = F.explode(F.when(F.col("o_orderstatus") == "F", F.array(F.lit(1), F.lit(-1))).otherwise(F.array(F.lit(1))))
    moved = rows.select("_e", done.alias("delta"))
    return shown(net_estimate(net_buckets(moved, F.col("_e"), F.col("delta"), M_MIDDLE), M_MIDDLE))


def occupancy_json_k(spark, d):
    rows = table(spark, d, "events").withColumn("k", F.get_json_object("props", "$.k"))
    return shown(distinct_estimate(rows, "k", told(OccupancyBitmap(M_SMALL)), ["event_type"]), "event_type")


def occupancy_url_hosts(spark, d):
    rows = table(spark, d, "pages").withColumn("host", F.element_at(F.split("url", "/"), 3))
    return shown(distinct_estimate(rows, "host", told(OccupancyBitmap(M_SMALL))))


def embeddings_array(spark, d):
    rows = table(spark, d, "embeddings").withColumn("e", F.array_join(F.transform("embedding", lambda x: F.round(x.cast("double") * 1e6).cast("long").cast("string")), ","))
    return shown(distinct_estimate(rows, "e", told(OccupancyBitmap(M_MIDDLE))))


def level_sample_rows(spark, d):
    sampled = rows_of_sampled_ids(table(spark, d, "orders"), "o_custkey", told(LevelSample()), 3, canonical_id("o_orderkey"))
    return shown(predicate_estimate(sampled, F.col("o_orderpriority") == "1-URGENT"))


def multires_levels(spark, d):
    built = sketch(table(spark, d, "lineitem"), "l_orderkey", told(MultiresBitmap(M_SMALL, 4)))
    return built.method.level_estimates(built.state, ()).select("level", "ones", F.round("n", DIGITS).alias("n"))


def _sample(spark, d):
    return row_sample(table(spark, d, "lineitem"), ["l_orderkey", "l_linenumber"], 100)


def sampling_scaleup(spark, d):
    return shown(scale_up(_sample(spark, d), "l_partkey", 0.1))


def sampling_sqrt(spark, d):
    return shown(root_scale(_sample(spark, d), "l_partkey", 0.1))


def sampling_frequencies(spark, d):
    return shown(singletons_doubletons(_sample(spark, d), "l_partkey"))


def lattice_leaf(spark, d):
    return shown(distinct_estimate(customer_traffic(spark, d), "id", told(OccupancyBitmap(M_MIDDLE)), ["day", "nation"]), text_day("day"), "nation")


def lattice_path_month_region(spark, d):
    store = experiments.customer_store(spark, d, told(OccupancyBitmap(M_MIDDLE)))
    return shown(store.query("month", "region").estimate(), F.col("start").cast("string").alias("month"), F.col("place").alias("region"))


def lattice_cache_vs_leaf(spark, d):
    store = experiments.customer_store(spark, d, told(OccupancyBitmap(M_MIDDLE)))
    cached = store.query("year", "region").estimate()
    direct = store.query_from_leaves("year", "region").estimate()
    return cached.exceptAll(direct).unionAll(direct.exceptAll(cached)).agg(F.count("*").alias("different"))


def lattice_travelling(spark, d):
    return shown(distinct_estimate(travelling_traffic(spark, d), "id", told(OccupancyBitmap(M_LARGE)), ["region"]), "region")


def lattice_sum_children(spark, d):
    nations = distinct_estimate(travelling_traffic(spark, d), "id", told(OccupancyBitmap(M_LARGE)), ["region", "nation"])
    return shown(sum_children(nations, ["region"]), "region")


def lattice_all_nodes(spark, d):
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    sets = (("year", "nation"), ("year",), ("nation",), ())
    return shown(all_nodes(rows, "id", told(OccupancyBitmap(M_MIDDLE)), sets, ["year", "nation"]), known("year"), known("nation"))


def lattice_exact_cube(spark, d):
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    sets = (("year", "region"), ("year",), ("region",), ())
    return exact_lattice(rows, "id", sets, ["year", "region"]).select(known("year"), known("region"), "n")


def lattice_topk(spark, d):
    rows = _month_region(spark, d)
    out = distinct_estimate(rows, "id", told(OccupancyBitmap(M_MIDDLE)), ["month", "nation"])
    return shown(out, text_day("month"), "nation").orderBy(F.desc("estimate"), "month", "nation").limit(10)


def lattice_empty_nodes(spark, d):
    """All nations, also those without traffic on the day."""
    one = customer_traffic(spark, d).where(F.col("day") == F.lit("1996-03-05").cast("date"))
    got = distinct_estimate(one, "id", told(OccupancyBitmap(M_SMALL)), ["nation"])
    nations = table(spark, d, "nation").select(F.col("n_nationkey").alias("nation"))
    return nations.join(got, "nation", "left").select("nation", F.round(F.coalesce("estimate", F.lit(0.0)), DIGITS).alias("estimate"))


#: An advertiser's two questions: a nation on a day, a region in a month.
SMALL_SLICE, LARGE_SLICE = (17, "1998-12-25"), (2, "1998-10-01")


def lattice_slices(spark, d):
    """Both slices from the states of the store, none of them counted anew."""
    method = told(OccupancyBitmap(M_SMALL))
    store = experiments.customer_store(spark, d, method)
    out = []
    for name, node, (place, start) in (("small", ("day", "nation"), SMALL_SLICE), ("large", ("month", "region"), LARGE_SLICE)):
        part = store.query(*node).state.where((F.col("place") == place) & (F.col("start") == F.lit(start).cast("date")))
        one = method.estimate(method.fold(part, ()), ())
        out.append(one.select(F.lit(name).alias("slice"), F.round("estimate", DIGITS).alias("estimate")))
    return out[0].unionByName(out[1])


def lattice_hours(spark, d):
    """The events' own lattice: hours by event type, rolled up along the path to days and to weeks of all types."""
    regions = table(spark, d, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    store = LatticeStore(scratch(spark, "lattice"), told(OccupancyBitmap(M_SMALL)), regions, ("hour", "event_type"))
    store.build_leaves(visitors(spark, d))
    out = []
    for node in (("hour", "event_type"), ("day", "event_type"), ("week", "all")):
        at = F.date_format("start", "yyyy-MM-dd HH") if node[0] == "hour" else F.col("start").cast("string")
        got = store.query(*node).estimate()
        out.append(got.select(F.lit(node[0]).alias("level"), at.alias("start"), F.coalesce("place", F.lit("all")).alias("event_type"), F.round("estimate", DIGITS).alias("estimate")))
    return out[0].unionByName(out[1]).unionByName(out[2])


def all_nodes_registers(spark, d):
    """Every node on the fly by another method than bitmaps."""
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    out = all_nodes(rows, "id", told(TrailRegisters(64)), (("year", "region"), ("year",), ("region",), ()), ["year", "region"])
    return shown(out, known("year"), known("region"))


def all_nodes_level_sample(spark, d):
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    out = all_nodes(rows, "id", told(LevelSample()), (("year", "region"), ("year",), ()), ["year", "region"])
    return shown(out, known("year"), known("region"))


def pivot_day_types(spark, d):
    """Exact visitors per day, a column for each event type."""
    got = visitors(spark, d).groupBy("day").pivot("event_type", ["view", "click", "purchase"]).agg(F.countDistinct("id"))
    return got.select(text_day("day"), *(F.coalesce(c, F.lit(0)).alias(c) for c in ("view", "click", "purchase")))


def rollup_exact(spark, d):
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    return rows.rollup("region", "year").agg(F.countDistinct("id").alias("n")).select(known("region"), known("year"), "n")


def cube_rows(spark, d):
    """Rows and customers at all four kinds of nodes."""
    rows = customer_traffic(spark, d).withColumn("year", F.year("day"))
    return rows.cube("region", "year").agg(F.count("*").alias("orders"), F.countDistinct("id").alias("n")).select(known("region"), known("year"), "orders", "n")


def asof_last_estimate(spark, d):
    """Each day with the last weekly estimate whose week had begun."""
    rows = visitors(spark, d).withColumn("week", time_value("week", F.col("day")))
    weekly = distinct_estimate(rows, "id", told(OccupancyBitmap(M_SMALL)), ["week"]).select(F.col("week").alias("day"), F.round("estimate", DIGITS).alias("estimate"))
    return asof_join(rows.select("day").distinct(), weekly, "day").select(text_day("day"), "estimate")


#: Runs of campaigns, which overlap: name, first and last day.
CAMPAIGNS = (("spring", "1996-03-01", "1996-05-31"), ("may", "1996-05-01", "1996-05-31"), ("two_years", "1997-01-01", "1998-12-31"))


def interval_campaigns(spark, d):
    """Customers reached in each campaign's interval, from daily states."""
    told_runs = spark.createDataFrame(CAMPAIGNS, "campaign string, start string, end string")
    runs = told_runs.select("campaign", F.col("start").cast("date").alias("start"), F.col("end").cast("date").alias("end"))
    daily = sketch(customer_traffic(spark, d), "id", told(OccupancyBitmap(M_MIDDLE)), ["day"])
    held = interval_join(daily.state, runs, "day")
    return shown(daily.method.estimate(daily.method.fold(held, ["campaign"]), ["campaign"]), "campaign")


def intersection_years(spark, d):
    orders = table(spark, d, "orders").withColumn("y", F.year("o_orderdate"))
    part = lambda y: sketch(orders.where(F.col("y") == y), "o_custkey", told(OccupancyBitmap(M_MIDDLE)))
    return shown(intersection(part(1996), part(1997)))


def new_visitors_anti(spark, d):
    seen = visitors(spark, d).select("day", "id").distinct()
    earlier = seen.select(F.col("day").alias("before"), F.col("id").alias("known"))
    fresh = seen.join(earlier, (F.col("id") == F.col("known")) & (F.col("before") < F.col("day")), "left_anti")
    return fresh.groupBy("day").agg(F.count("*").alias("n")).select(text_day("day"), "n")


def window_moving_avg(spark, d):
    daily = visitors(spark, d).groupBy("day").agg(F.countDistinct("id").alias("n"))
    last = Window.orderBy("day").rowsBetween(-6, 0)  # one row a day
    return daily.select(text_day("day"), "n", F.round(F.avg("n").over(last), DIGITS).alias("avg7"))


def set_ops_union_check(spark, d):
    orders = table(spark, d, "orders").withColumn("y", F.year("o_orderdate"))
    part = lambda y: orders.where(F.col("y") == y).select("o_custkey")
    method = told(OccupancyBitmap(M_MIDDLE))
    merged = sketch(part(1996), "o_custkey", method).merge(sketch(part(1997), "o_custkey", method)).estimate()
    union = part(1996).union(part(1997)).agg(F.countDistinct("o_custkey").alias("n_union"))
    both = part(1996).intersect(part(1997)).agg(F.count("*").alias("n_both"))
    return union.join(both).join(merged.select(F.round("estimate", DIGITS).alias("estimate")))


def error_ladder(spark, d):
    return experiments.occupancy_ladder(table(spark, d, "orders"), "o_orderkey", experiments.ORACLE_SEEDS, experiments.ORACLE_SIZES)




def mixing_hash_registers(spark, d):
    """Registers over the mixing hash that stands for the ideal one, against the exact count."""
    rows = table(spark, d, "lineitem").select("l_orderkey")
    h = mixing_hash(canonical_id("l_orderkey"), 5)
    slot, rest = split_hash(h, 64)
    held = rows.select(slot.alias("slot"), (trailing_zeros(rest, 55) + 1).alias("rank")).groupBy("slot").agg(F.max("rank").alias("rank"))
    exact = rows.agg(F.countDistinct("l_orderkey").alias("exact"))
    got = TrailRegisters(64).estimate(held, ()).join(exact)
    return got.select((F.abs(F.col("estimate") / F.col("exact") - 1) < 0.6).alias("near"))


def builtin_hll(spark, d):
    """Spark's own sketches beside the exact count: whether their errors lie within four times what they promise."""
    got = table(spark, d, "lineitem").agg(
        F.countDistinct("l_orderkey").alias("exact"),
        F.approx_count_distinct("l_orderkey", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey", F.lit(12))).alias("b"),
    )
    near = lambda c, e: (F.abs(F.col(c) / F.col("exact") - 1) < e).alias(c)
    return got.select("exact", near("a", 0.08).alias("hll_pp"), near("b", 0.065).alias("hll_sketch"))


def builtin_theta(spark, d):
    got = table(spark, d, "lineitem").agg(F.countDistinct("l_orderkey").alias("exact"), F.expr("theta_sketch_estimate(theta_sketch_agg(l_orderkey))").alias("t"))
    return got.select("exact", (F.abs(F.col("t") / F.col("exact") - 1) < 0.065).alias("theta"))


def daily_visitors(spark, d):
    """Exact and estimated distinct visitors per day."""
    rows = visitors(spark, d)
    exact = rows.groupBy("day").agg(F.countDistinct("id").alias("exact"))
    return exact.join(distinct_estimate(rows, "id", told(OccupancyBitmap(M_SMALL)), ["day"]), "day").select(
        text_day("day"), "exact", F.round("estimate", DIGITS).alias("estimate")
    )


def domain_reduction(spark, d):
    """Ids cut to 16 and 32 bits: how many collide, and what the bitmap says of each."""
    return experiments.domain_reduction(table(spark, d, "documents"), "text", (16, 32, 60), M_LARGE)


Q = {
    "exact_distinct_multi": exact_distinct_multi,
    "exact_sorted_runs": exact_sorted_runs,
    "occupancy_events_user": simple("events", "user_id", OccupancyBitmap(M_SMALL), ("event_type",)),
    "occupancy_orders_cust": simple("orders", "o_custkey", OccupancyBitmap(planning.occupancy_params(15_000, rho=5.0)), ("o_orderpriority",)),
    "occupancy_lineitem_order": simple("lineitem", "l_orderkey", OccupancyBitmap(M_LARGE)),
    "occupancy_by_day": occupancy_by_day,
    "occupancy_by_week": occupancy_by_week,
    "occupancy_by_month_region": occupancy_by_month_region,
    "occupancy_grouping_sets": occupancy_grouping_sets,
    "occupancy_merge_years": occupancy_merge_years,
    "occupancy_urls": simple("pages", "url", OccupancyBitmap(M_SMALL)),
    "occupancy_url_hosts": occupancy_url_hosts,
    "occupancy_text": simple("documents", "text", OccupancyBitmap(M_MIDDLE), ("lang",)),
    "occupancy_composite": simple("lineitem", ["l_orderkey", "l_linenumber"], OccupancyBitmap(M_LARGE)),
    "occupancy_conversations": simple("conversations", ["conv_id", "turn"], OccupancyBitmap(M_SMALL)),
    "occupancy_embeddings": embeddings_array,
    "occupancy_json_k": occupancy_json_k,
    "occupancy_sliding_7d": occupancy_sliding_7d,
    "occupancy_sliding_last_seen": occupancy_sliding_last_seen,
    "occupancy_chunk_layout": occupancy_chunk_layout,
    "occupancy_folded": occupancy_folded,
    "occupancy_images": simple("orders", "o_custkey", OccupancyBitmap(M_SMALL, images=4)),
    "geometric_single": simple("lineitem", "l_orderkey", GeometricBitmap()),
    "geometric_copies": simple("lineitem", "l_orderkey", GeometricBitmap(16)),
    "geometric_averaged": simple("lineitem", "l_orderkey", GeometricBitmap(64, averaged=True)),
    "geometric_as_printed": simple("lineitem", "l_orderkey", GeometricBitmap(64, averaged=True, as_printed=True)),
    "max_trail": simple("orders", "o_custkey", MaxTrail(), ("o_orderstatus",)),
    "trail_registers": simple("lineitem", "l_orderkey", TrailRegisters(64)),
    "trail_registers_truncated": simple("lineitem", "l_orderkey", TrailRegisters(64, keep=0.7)),
    "trail_registers_small": simple("lineitem", "l_orderkey", TrailRegisters(64, cap=(1 << planning.register_bits(15_000, 64)) - 1)),
    "min_image": simple("orders", "o_custkey", MinImage(16)),
    "min_image_exponential": simple("orders", "o_custkey", MinImage(16, image="exponential")),
    "k_min_sample": simple("lineitem", "l_orderkey", KMinSample()),
    "k_min_median": simple("lineitem", "l_orderkey", KMinSample(copies=5)),
    "kth_min_log": simple("lineitem", "l_orderkey", KthMinAveraged(16, 8)),
    "kth_min_inverse": simple("lineitem", "l_orderkey", KthMinAveraged(16, 8, "inverse")),
    "kth_min_sqrt": simple("lineitem", "l_orderkey", KthMinAveraged(16, 8, "sqrt")),
    "zero_bucket_ratio": simple("orders", "o_custkey", ZeroBucketRatio(32)),
    "level_sample": simple("lineitem", "l_orderkey", LevelSample()),
    "level_sample_signature": simple("lineitem", "l_orderkey", LevelSample(scale=576, signature=True)),
    "level_sample_rows": level_sample_rows,
    "multires": simple("lineitem", "l_orderkey", MultiresBitmap(M_SMALL, 4)),
    "multires_cumulative": simple("lineitem", "l_orderkey", MultiresBitmap(M_SMALL, 4, base_rule="cumulative")),
    "multires_levels": multires_levels,
    "multires_split4": simple("lineitem", "l_orderkey", MultiresBitmap(M_SMALL, 3, split=4)),
    "occupancy_net": occupancy_net,
    "sampling_scaleup": sampling_scaleup,
    "sampling_sqrt": sampling_sqrt,
    "sampling_frequencies": sampling_frequencies,
    "lattice_leaf": lattice_leaf,
    "lattice_path_month_region": lattice_path_month_region,
    "lattice_cache_vs_leaf": lattice_cache_vs_leaf,
    "lattice_travelling": lattice_travelling,
    "lattice_sum_children": lattice_sum_children,
    "lattice_all_nodes": lattice_all_nodes,
    "lattice_exact_cube": lattice_exact_cube,
    "lattice_topk": lattice_topk,
    "lattice_empty_nodes": lattice_empty_nodes,
    "lattice_slices": lattice_slices,
    "lattice_hours": lattice_hours,
    "all_nodes_registers": all_nodes_registers,
    "all_nodes_level_sample": all_nodes_level_sample,
    "pivot_day_types": pivot_day_types,
    "rollup_exact": rollup_exact,
    "cube_rows": cube_rows,
    "asof_last_estimate": asof_last_estimate,
    "interval_campaigns": interval_campaigns,
    "level_sample_median": simple("lineitem", "l_orderkey", LevelSample(copies=5)),
    "k_min_large": simple("lineitem", "l_orderkey", KMinSample(t=20)),
    "mixing_hash_registers": mixing_hash_registers,
    "occupancy_part_brand": simple("part", "p_brand", OccupancyBitmap(M_SMALL)),
    "occupancy_labels": simple("labels", "doc_id", OccupancyBitmap(M_SMALL), ("quality",)),
    "occupancy_benchmark": simple("benchmark", "text", OccupancyBitmap(M_SMALL)),
    "intersection_years": intersection_years,
    "new_visitors_anti": new_visitors_anti,
    "window_moving_avg": window_moving_avg,
    "set_ops_union_check": set_ops_union_check,
    "daily_visitors": daily_visitors,
    "domain_reduction": domain_reduction,
    "error_ladder": error_ladder,
    "space_table": experiments.space_table,
    "builtin_hll": builtin_hll,
    "builtin_theta": builtin_theta,
    "stream_daily": experiments.stream_daily,
    "stream_sliding": experiments.stream_sliding,
    "stream_registers": experiments.stream_registers,
    "stream_minima": experiments.stream_minima,
    "stream_sessions": experiments.stream_sessions,
    "reduction_effect": experiments.reduction_effect,
    "claims": experiments.claims,
    "error_50_runs": experiments.error_50_runs,
    "error_by_space": experiments.error_by_space,
    "run_times": experiments.run_times,
    "copies_scaling": experiments.copies_scaling,
    "hash_strength": experiments.hash_strength,
    "multires_degenerates": experiments.multires_degenerates,
    "parallel_images": experiments.parallel_images,
    "merge_speed": experiments.merge_speed,
    "lattice_cost": experiments.lattice_cost,
    "load_error": experiments.load_error,
    "paper_size": experiments.paper_size_errors,
}

