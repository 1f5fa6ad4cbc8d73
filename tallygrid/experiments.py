"""The experiments: errors of repeated runs at equal space, run times, merges, lattice costs.

Runs differ by seed and are built side by side; each is an aggregate whose
result is one small row, so one plan holds all runs of a method.
"""

from __future__ import annotations

import functools
import json
import math
from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tallygrid.functions.hashing import WORD_BITS, Linear, bucket, canonical_id, coefficients, family, linear_hash, one_bit, reduce_domain, spread
from tallygrid.operators.copies import copies_by_run
from tallygrid.operators.geometric import TOP_BIT, GeometricBitmap
from tallygrid.operators.interval import KMinSample, KthMinAveraged, MinImage
from tallygrid.operators.level_sample import LevelSample
from tallygrid.operators.multires import MultiresBitmap
from tallygrid.operators.occupancy import OccupancyBitmap, occupancy_estimate
from tallygrid.operators.registers import TrailRegisters
from tallygrid.operators.runs import form_of, space_states
from tallygrid.operators.sketch import Method, sketch
from tallygrid.plans import accuracy, planning
from tallygrid.plans.lattice import LatticeStore
from tallygrid.sources.scratch import scratch, written
from tallygrid.sources.tables import customer_traffic, paper_size, table, visitors
from tallygrid.streaming.sketches import event_stream, run_to_table, session_estimates, stored_estimates, upsert_states, windowed_states

#: The registered ladder: seeds and bitmap sizes that the SQL twin repeats.
ORACLE_SEEDS, ORACLE_SIZES = (1, 2, 3), (2_048, 4_096, 8_192, 16_384)
RUNS = 50
SESSION_GAP = "1 hour"
STRENGTH_SEEDS, LOAD_SEEDS = range(1, 21), range(1, 31)
#: Ids of the given tables in rising number.
LOAD_IDS = (("events", "user_id"), ("orders", "o_custkey"), ("orders", "o_orderkey"))
#: Ids are reduced to so many bits before the comparison, as in the published one.
REDUCED_BITS = 32


def customer_store(spark: SparkSession, sf_dir: str, method: Method) -> LatticeStore:
    regions = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    store = LatticeStore(scratch(spark, "lattice"), method, regions)
    store.build_leaves(customer_traffic(spark, sf_dir))
    return store


def _union(parts: Sequence[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, parts)


def occupancy_runs(rows: DataFrame, hashes: Sequence[tuple[int, Linear]], m: int) -> DataFrame:
    """(run, ones): all runs' bitmaps in one aggregate; ``rows`` has the canonical id _e."""
    names = F.array(*(F.lit(k) for k, _ in hashes))
    put = spread(rows, F.col("_e"), [h for _, h in hashes], ()).select(F.element_at(names, F.col("slot") + 1).alias("run"), bucket(F.col("h"), m).alias("p"))
    words = put.groupBy("run", F.expr(f"p div {WORD_BITS}").alias("word")).agg(F.bit_or(one_bit(F.col("p") % WORD_BITS)).alias("bits"))
    return words.groupBy("run").agg(F.sum(F.bit_count("bits")).cast("long").alias("ones"))


def occupancy_ladder(df: DataFrame, id_column: str, seeds: Sequence[int], sizes: Sequence[int]) -> DataFrame:
    """exact, estimate and error per size and seed."""
    rows = df.select(canonical_id(id_column).alias("_e")).where("_e IS NOT NULL")
    exact = df.agg(F.countDistinct(id_column).alias("exact"))
    parts = []
    for m in sizes:
        runs = occupancy_runs(rows, [(s, family(1, s)[0]) for s in seeds], m)
        parts.append(runs.select(F.lit(m).alias("m"), F.col("run").alias("seed"), occupancy_estimate(m, F.col("ones")).alias("n")))
    return _union(parts).join(F.broadcast(exact)).select(
        "m", "seed", "exact", F.round("n", 4).alias("estimate"), F.round(F.col("n") / F.col("exact") - 1, 6).alias("error")
    )


def orders_held(spark: SparkSession, sf_dir: str) -> int:
    """Distinct orders, one at least: what the closed forms are taken at."""
    return max(1, table(spark, sf_dir, "orders").agg(F.countDistinct("o_orderkey")).first()[0])


#: Published operating point: ids and the error that is asked for.
POINT_N, POINT_ERROR = 1.5e6, 1e-3


def space_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed forms at the published operating points, brought to the orders of the table: the load stays, the error grows with the root."""
    n = orders_held(spark, sf_dir)
    error = POINT_ERROR * math.sqrt(POINT_N / n)
    slots = math.ceil((planning.TRUNCATED_ERROR / error) ** 2)
    rows = [
        ("geometric_averaged", error, planning.space_for_error("geometric_averaged", error, id_bits=128) / 8),
        ("registers_truncated_4bit", error, 4 * slots / 8),
        ("registers_truncated_derived", error, planning.space_for_error("registers_truncated", error, n) / 8),
        ("occupancy_at_register_space", planning.occupancy_stderr(n, n / (4 * slots)), 4 * slots / 8),
        ("occupancy", error, float(planning.occupancy_params(n, error) // 8)),
    ]
    return spark.createDataFrame([(name, round(e, 8), b) for name, e, b in rows], "method string, stderr double, bytes double")


def at_space(method: str, kb: int, n: float, seed: int = 1) -> Method:
    """A method with what a published space pays for, scaled to ``n`` ids."""
    p = planning.scaled_params(method, kb, n)
    if method == "occupancy":
        return OccupancyBitmap(p["m"], seed=seed)
    if method == "multires":
        return MultiresBitmap(p["m"], p["levels"], p["m_last"], seed=seed)
    if method == "geometric_averaged":
        return GeometricBitmap(p["slots"], averaged=True, seed=seed)
    if method == "geometric_copies":
        return GeometricBitmap(p["copies"], seed=seed)
    if method in ("registers", "registers_truncated"):
        return TrailRegisters(p["slots"], keep=1.0 if method == "registers" else 0.7, seed=seed)
    if method == "kth_min":
        return KthMinAveraged(p["slots"], p["k"], "log", seed=seed)
    if method == "k_min":
        return KMinSample(1, scale=p["k"], seed=seed)
    if method == "level_sample":
        return LevelSample(1, scale=p["kept"], seed=seed)
    raise ValueError(method)


#: The eight compared methods; the interval one is the averaged k-th minimum with its logarithmic estimate.
COMPARED = ("occupancy", "multires", "registers", "registers_truncated", "geometric_averaged", "geometric_copies", "kth_min", "level_sample")


def run_literal(method: Method, seeds: Sequence[int]) -> Column:
    """An array of (run, f): the hash functions of each seed, one literal."""
    told = [{"run": s, "f": [{"a1": h.a >> 31, "a0": h.a & (1 << 31) - 1, "b": h.b} for h in replace(method, seed=s).hashes()]} for s in seeds]
    return F.from_json(F.lit(json.dumps(told)), "array<struct<run:int,f:array<struct<a1:bigint,a0:bigint,b:bigint>>>>")


def run_states(ids: DataFrame, method: Method, seeds: Sequence[int]) -> DataFrame:
    """States by run: all seeds' sketches of ``ids`` (column _e) in one aggregate."""
    if isinstance(method, GeometricBitmap) and not method.averaged:
        return copies_by_run(ids, "_e", seeds, method.slots, TOP_BIT)
    rows = ids.select("_e", F.explode(run_literal(method, seeds)).alias("r")).select("_e", "r.run", "r.f")
    updates = method.updates(rows, F.col("_e"), ["run"], F.col("f"))
    return method.fold(updates, ["run"])


def built_states(ids: DataFrame, method: Method, seeds: Sequence[int]) -> DataFrame:
    """``run_states``, filled in arrays where the method has such a form."""
    if form_of(method):
        return space_states(ids, {0: method}, seeds).drop("space_kb")
    return run_states(ids, method, seeds)


def run_estimates(ids: DataFrame, n: int, name: str, kbs: Sequence[int], seeds: Sequence[int]) -> DataFrame:
    """(method, space_kb, run, estimate) of one method at spaces scaled from the published ladder to ``n`` ids."""
    methods = {kb: at_space(name, kb, n) for kb in kbs}
    if name == "geometric_copies":  # the copies of a smaller space are the first ones of the largest
        most = max(methods.values(), key=lambda m: m.slots)
        held = written(run_states(ids, most, seeds), "copies")
        states = {kb: held.where(F.col("slot") < m.slots) for kb, m in methods.items()}
    elif all(form_of(m) for m in methods.values()):  # ids are hashed once a run for all spaces
        held = written(space_states(ids, methods, seeds), f"states-{name}", ["space_kb"])
        states = {kb: held.where(F.col("space_kb") == kb).drop("space_kb") for kb in methods}
    else:
        states = {kb: run_states(ids, m, seeds) for kb, m in methods.items()}
    parts = [
        methods[kb].estimate(state, ["run"]).select(F.lit(name).alias("method"), F.lit(kb).alias("space_kb"), "run", F.col("estimate").cast("double").alias("estimate"))
        for kb, state in states.items()
    ]
    return _union(parts)


def reduced_ids(df: DataFrame, id_column: str, how: str = "md5_60") -> DataFrame:
    """The distinct ids, cut to ``REDUCED_BITS``, as a written table that all runs share, in as many parts as there are cores."""
    ids = df.select(reduce_domain(canonical_id(id_column, how=how), REDUCED_BITS).alias("_e")).where("_e IS NOT NULL").distinct()
    return written(ids.repartition(df.sparkSession.sparkContext.defaultParallelism), "ids")


def compared(df: DataFrame, id_column: str, kbs: Sequence[int] = planning.LADDER_KB, seeds: Sequence[int] = range(1, RUNS + 1), methods: Sequence[str] = COMPARED, how: str = "md5_60") -> DataFrame:
    """(method, space_kb, run, estimate, exact): every method at every space, one plan a method, its runs as rows."""
    ids = reduced_ids(df, id_column, how)
    exact = ids.count()
    n = df.select(id_column).distinct().count()
    runs = [written(run_estimates(ids, n, m, kbs, seeds), f"runs-{m}") for m in methods]
    return _union(runs).withColumn("exact", F.lit(exact))


def rounded(measured: DataFrame, digits: int = 6) -> DataFrame:
    kept = ("bias", "stderr", "max_error", "median_error")
    return measured.select(*(F.round(c, digits).alias(c) if c in kept else F.col(c) for c in measured.columns))


def error_50_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bias, standard, maximum and median error of 50 runs: eight methods at ten spaces."""
    return rounded(accuracy.measures(compared(table(spark, sf_dir, "orders"), "o_orderkey")))


def error_by_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which method wins at each space, and how its errors change from one space to the next; a peak is a rise."""
    measured = written(accuracy.measures(compared(table(spark, sf_dir, "orders"), "o_orderkey")), "errors")
    here, along = Window.partitionBy("space_kb"), Window.partitionBy("method").orderBy("space_kb")
    out = measured.withColumns(
        {
            "rank_max": F.rank().over(here.orderBy("max_error")),
            "rank_median": F.rank().over(here.orderBy("median_error")),
            "max_change": F.col("max_error") / F.lag("max_error").over(along),
            "median_change": F.col("median_error") / F.lag("median_error").over(along),
        }
    )
    peak = lambda c: F.coalesce(F.col(c) > 1, F.lit(False))
    return out.select(
        "method", "space_kb", "runs", F.round("max_error", 6).alias("max_error"), F.round("median_error", 6).alias("median_error"), "rank_max", "rank_median",
        F.round("max_change", 4).alias("max_change"), F.round("median_change", 4).alias("median_change"),
        peak("max_change").alias("max_peak"), peak("median_change").alias("median_peak"),
    )


def claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Published orderings and whether they hold here: (claim, value, holds), from the errors of 50 runs."""
    measured = accuracy.measures(compared(table(spark, sf_dir, "orders"), "o_orderkey"))
    wide = measured.groupBy("space_kb").pivot("method", list(COMPARED)).agg(F.first("max_error").alias("max"), F.first("median_error").alias("median"))
    wide = written(wide, "claims")
    at = lambda c, kb: F.max(F.when(F.col("space_kb") == kb, F.col(c)))
    rivals = [m for m in COMPARED if m not in ("occupancy", "multires")]
    least = lambda kind, names: F.least(*(F.col(f"{m}_{kind}") for m in names))
    roomy = F.col("space_kb") >= 100
    fall = lambda m: at(f"{m}_median", 25) / at(f"{m}_median", 250)
    better = lambda a, b: F.count_if(F.col(f"{a}_median") < F.col(f"{b}_median"))
    told = [
        ("25 KB: multi-resolution over the best other, maximum", at("multires_max", 25) / F.max(F.when(F.col("space_kb") == 25, least("max", [m for m in COMPARED if m != "multires"]))), lambda v: v <= 1),
        ("25 KB: bitmap over plain registers, maximum", at("occupancy_max", 25) / at("registers_max", 25), lambda v: v > 1),
        ("50 KB: bitmap over the best but multi-resolution, maximum", at("occupancy_max", 50) / F.max(F.when(F.col("space_kb") == 50, least("max", rivals))), lambda v: v < 1),
        ("from 100 KB: spaces where the bitmap beats all but multi-resolution, maximum and median", F.count_if(roomy & (F.col("occupancy_max") < least("max", rivals)) & (F.col("occupancy_median") < least("median", rivals))).cast("double"), lambda v: v == 7),
        ("fall of the median from 25 to 250 KB: bitmap over the best other", fall("occupancy") / F.greatest(*(fall(m) for m in COMPARED if m != "occupancy")), lambda v: v > 1),
        ("truncated over plain registers, mean of medians", F.avg(F.col("registers_truncated_median") / F.col("registers_median")), lambda v: v.between(0.7, 1.1)),
        ("averaged k-th minimum over level sample, mean of medians", F.avg(F.col("kth_min_median") / F.col("level_sample_median")), lambda v: v > 1),
        ("spaces where the averaged geometric bitmap beats copies", better("geometric_averaged", "geometric_copies").cast("double"), lambda v: v > 5),
    ]
    row = wide.agg(*(value.alias(f"v{k}") for k, (_, value, _) in enumerate(told)))
    each = F.array(*(F.struct(F.lit(name).alias("claim"), F.round(f"v{k}", 4).alias("value"), holds(F.col(f"v{k}")).alias("holds")) for k, (name, _, holds) in enumerate(told)))
    return row.select(F.explode(each).alias("x")).select("x.*")


def reduction_effect(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What reducing ids to 32 bits does to the comparison: theoretical errors for the orders at equal space when vectors and samples hold 32 or 256 bits."""
    n = orders_held(spark, sf_dir)
    rows = []
    for bits in (REDUCED_BITS, 256):
        for kb in planning.LADDER_KB:
            for method in COMPARED:
                params = planning.scaled_params(method, kb, n, bits)
                rows.append((method, bits, kb, round(planning.theory_stderr(method, n, **params), 8)))
    told = spark.createDataFrame(rows, "method string, id_bits int, space_kb int, stderr double")
    return told.withColumn("rank", F.rank().over(Window.partitionBy("id_bits", "space_kb").orderBy("stderr")))


def run_times(spark: SparkSession, sf_dir: str, runs: int = RUNS) -> DataFrame:
    """Mean seconds of ``runs`` builds over all entries, per method and space: the runs are rows of one plan, whose time is shared among them."""
    entries = table(spark, sf_dir, "lineitem")
    n = entries.select("l_orderkey").distinct().count()
    rows = written(entries.select(reduce_domain(canonical_id("l_orderkey", how="xx64"), REDUCED_BITS).alias("_e")).repartition(spark.sparkContext.defaultParallelism), "entries")
    out = []
    for name in COMPARED:
        for kb in planning.LADDER_KB:
            method = at_space(name, kb, n)
            build = lambda m=method: m.estimate(built_states(rows, m, range(1, runs + 1)), ["run"])
            seconds = accuracy.timed(build, 1, warm=kb == planning.LADDER_KB[0]) / runs
            out.append((name, kb, runs, round(seconds, 5), accuracy.hashes_per_element(name, getattr(method, "slots", 1))))
    return spark.createDataFrame(out, "method string, space_kb int, runs int, mean_sec double, hashes int")


def copies_scaling(spark: SparkSession, sf_dir: str, copies: Sequence[int] = (1_250, 5_000, 12_500)) -> DataFrame:
    """The cost of many hash functions per element, in the published numbers: seconds by number of copies, and against the averaged form of two hashes."""
    rows = written(table(spark, sf_dir, "orders").select("o_orderkey").repartition(spark.sparkContext.defaultParallelism), "entries")
    once = accuracy.timed(lambda: sketch(rows, "o_orderkey", GeometricBitmap(copies[0], averaged=True)).estimate(), 3)
    out = []
    for c in copies:
        seconds = accuracy.timed(lambda c=c: sketch(rows, "o_orderkey", GeometricBitmap(c)).estimate(), 1, warm=c == copies[0])
        out.append((c, round(seconds, 4), round(seconds / once, 2)))
    return spark.createDataFrame(out, "copies int, mean_sec double, times_averaged double")


def hash_strength(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Median error over seeds: strong and weak coefficients, scrambled and dense ids."""
    orders = table(spark, sf_dir, "orders")
    n = orders.select("o_orderkey").distinct().count()
    parts = []
    for ids in ("scrambled", "dense"):
        rows = orders.select(canonical_id("o_orderkey", how="md5_60" if ids == "scrambled" else "identity").alias("_e"))
        for weak in (False, True):
            runs = occupancy_runs(rows, [(s, family(1, s, weak)[0]) for s in STRENGTH_SEEDS], n)
            parts.append(runs.select(F.concat_ws("_", F.lit(ids), F.lit("weak" if weak else "strong")).alias("method"), "run", occupancy_estimate(n, F.col("ones")).alias("estimate"), F.lit(n).alias("exact")))
    return rounded(accuracy.measures(_union(parts), ("method",)))


def multires_degenerates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels of the multi-resolution bitmap planned for the orders over the published ladder, at equal load."""
    n = orders_held(spark, sf_dir)
    rows = []
    for kb in planning.LADDER_KB:
        plan = planning.plan_multires_for_space(n, max(1, round(kb * 8192 * n / planning.PAPER_N)))
        rows.append((kb, plan.levels, plan.m, plan.m_last, plan.bits))
    return spark.createDataFrame(rows, "space_kb int, levels int, m int, m_last int, bits int")


#: Numbers of images that share the space of one.
IMAGES = (1, 2, 4, 8)


def parallel_images(spark: SparkSession, sf_dir: str, seeds: Sequence[int] = range(1, RUNS + 1)) -> DataFrame:
    """One bitmap of m buckets against the mean of r bitmaps of m / r: errors of 50 seeds."""
    orders = table(spark, sf_dir, "orders").select("o_custkey")
    n = orders.distinct().count()
    ids = reduced_ids(orders, "o_custkey")
    parts = []
    for r in IMAGES:
        method = OccupancyBitmap(max(1, n // r), images=r)
        parts.append(method.estimate(run_states(ids, method, seeds), ["run"]).select(F.lit(r).alias("images"), "run", "estimate", F.lit(n).alias("exact")))
    return rounded(accuracy.measures(_union(parts), ("images",)))


#: Merges whose mean time is told.
MERGES = 10


def merge_speed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Yearly states of equal space merged: mean seconds per method, and whether the result is the direct build's."""
    rows = table(spark, sf_dir, "lineitem").select(F.year("l_shipdate").alias("year"), "l_orderkey")
    out = []
    n = rows.select("l_orderkey").distinct().count()
    for name in ("occupancy", "multires", "registers", "geometric_averaged", "kth_min", "k_min", "level_sample"):
        method = at_space(name, 100, n)
        yearly = sketch(rows, "l_orderkey", method, ["year"])
        yearly = replace(yearly, state=written(yearly.state, "yearly"))
        merged = yearly.roll_up(()).state
        direct = sketch(rows, "l_orderkey", method).state
        differ = merged.exceptAll(direct.select(*merged.columns)).count() + direct.select(*merged.columns).exceptAll(merged).count()
        seconds = accuracy.timed(lambda y=yearly: y.roll_up(()).estimate(), MERGES)
        out.append((name, differ == 0, yearly.state.count(), MERGES, round(seconds, 4)))
    return spark.createDataFrame(out, "method string, same boolean, state_rows long, merges int, mean_sec double")


#: A series of queries, asked twice.
QUERIED = (("month", "nation"), ("month", "region"), ("year", "region"), ("year", "all"), ("all", "all"))


def lattice_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """State rows read for a series of queries, how many of them found their node stored, and state updates per row of traffic.

    Leaves folded for each query; along the path that is kept; and every node updated by every row.
    """
    out = []
    for kind in ("leaves", "path"):
        store = customer_store(spark, sf_dir, OccupancyBitmap(4_096))
        for node in (*QUERIED, *QUERIED):
            (store.query if kind == "path" else store.query_from_leaves)(*node).state.count()
        out.append((kind, store.rolled, store.hits, 1))
    out.append(("all_nodes", 0, 2 * len(QUERIED), 1 + len(QUERIED)))
    return spark.createDataFrame(out, "kind string, state_rows long, hits int, updates_per_row int")


def load_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bitmap's error at fixed load falls with the root of the number of ids: users, customers and orders."""
    parts = []
    for name, column in LOAD_IDS:
        ids = table(spark, sf_dir, name).select(column).where(F.col(column).isNotNull()).distinct()
        n = ids.count()
        m = max(1, n // 4)
        runs = occupancy_runs(ids.select(canonical_id(column).alias("_e")), [(s, family(1, s)[0]) for s in LOAD_SEEDS], m)
        held = F.lit(n).cast("long")
        parts.append(runs.select(F.lit(column).alias("ids"), held.alias("n"), "run", occupancy_estimate(m, F.col("ones")).alias("estimate"), held.alias("exact")))
    return rounded(accuracy.measures(_union(parts), ("ids", "n")))


#: Runs of the registered query at the published number of ids; copies cost as much there as all others together.
PAPER_RUNS, PAPER_METHODS = 5, tuple(m for m in COMPARED if m != "geometric_copies")


def paper_size_errors(spark: SparkSession, sf_dir: str, runs: int = PAPER_RUNS, methods: Sequence[str] = PAPER_METHODS, kbs: Sequence[int] = planning.LADDER_KB) -> DataFrame:
    """Ids in the published number at the published spaces (synthetic ids)."""
    return rounded(accuracy.measures(compared(paper_size(spark), "id", kbs, range(1, runs + 1), methods, "xx64")))


def domain_reduction(df: DataFrame, id_column: str, widths: Sequence[int], m: int) -> DataFrame:
    """Per id width: distinct reduced ids and the bitmap's estimate on them."""
    h = family(1)[0]
    parts = []
    for bits in widths:
        rows = df.select(reduce_domain(canonical_id(id_column), bits).alias("_e")).where("_e IS NOT NULL")
        counted = rows.agg(F.countDistinct("_e").alias("n"), F.countDistinct(bucket(linear_hash(F.col("_e"), h), m)).alias("ones"))
        parts.append(counted.select(F.lit(bits).alias("bits"), "n", F.round(occupancy_estimate(m, F.col("ones")), 4).alias("estimate")))
    return _union(parts)


def _event_states(spark: SparkSession, sf_dir: str, method: Method, length: str, slide: str | None = None) -> DataFrame:
    """(period, estimate) of all windows of the events, read as a stream and folded into stored states."""
    # files need not be in time order: in one trigger no row of a closed day is late
    stream = event_stream(spark, f"{sf_dir}/events*.parquet", table(spark, sf_dir, "events"), files=None)
    root = scratch(spark, "stream")
    upsert_states(windowed_states(stream, "user_id", method, length, slide), method, ("period",), f"{root}/states", f"{root}/log")
    got = stored_estimates(spark, method, ("period",), f"{root}/states")
    return got.select(F.to_date("period.start").cast("string").alias("day"), F.round("estimate", 4).alias("estimate"))


def stream_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream: every day with its estimate, the open last one too."""
    return _event_states(spark, sf_dir, OccupancyBitmap(1_024, id_how="md5_60"), "1 day")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows of seven days that begin daily, by their first day."""
    return _event_states(spark, sf_dir, OccupancyBitmap(1_024, id_how="md5_60"), "7 days", "1 day")


def stream_registers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Registers of each day, folded by maximum as rows arrive."""
    return _event_states(spark, sf_dir, TrailRegisters(64, id_how="md5_60"), "1 day")


def stream_minima(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Least hash values of each day."""
    return _event_states(spark, sf_dir, MinImage(16, id_how="md5_60"), "1 day")


def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed sessions of an event type, an hour without an event apart, with their distinct visitors."""
    stream = event_stream(spark, f"{sf_dir}/events*.parquet", table(spark, sf_dir, "events"), files=None, late="1 second")
    got = run_to_table(session_estimates(stream, "user_id", "event_type", OccupancyBitmap(1_024, id_how="md5_60"), SESSION_GAP), scratch(spark, "stream"))
    return got.select("event_type", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "ones", F.round("estimate", 4).alias("estimate"))
