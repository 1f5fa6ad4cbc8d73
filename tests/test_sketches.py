"""Every estimator: states against sets, merges bit by bit, odd inputs, plans."""

from __future__ import annotations

import hashlib
import math
import statistics
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from tallygrid.functions.hashing import P, canonical_id, family, linear_hash, linear_hash_decimal, trailing_ones, trailing_zeros
from tallygrid.operators.exact import exact_distinct, exact_sorted
from tallygrid.operators.geometric import GeometricBitmap
from tallygrid.operators.interval import KMinSample, KthMinAveraged, MinImage
from tallygrid.operators.level_sample import LevelSample, predicate_estimate, rows_of_sampled_ids
from tallygrid.operators.multires import MultiresBitmap
from tallygrid.operators.occupancy import OccupancyBitmap, chunks, estimate_chunks, merge_chunks
from tallygrid.operators.registers import MaxTrail, TrailRegisters
from tallygrid.operators.sampling import root_scale, row_sample, scale_up
from tallygrid.operators.sketch import distinct_estimate, load
from tallygrid.operators.sketch import sketch as build
from tallygrid.operators.zero_bucket import ZeroBucketRatio

METHODS = [
    OccupancyBitmap(512), OccupancyBitmap(256, images=3), GeometricBitmap(), GeometricBitmap(8), GeometricBitmap(16, averaged=True), MaxTrail(),
    TrailRegisters(32), TrailRegisters(32, keep=0.7), TrailRegisters(32, cap=7), MinImage(4), MinImage(4, image="exponential"), KMinSample(scale=20),
    KMinSample(scale=20, copies=3), KthMinAveraged(4, 5), KthMinAveraged(4, 5, "sqrt"), KthMinAveraged(4, 5, "inverse"), ZeroBucketRatio(16),
    LevelSample(scale=30), LevelSample(scale=30, signature=True), MultiresBitmap(64, 4), MultiresBitmap(64, 3, 128, "cumulative"), MultiresBitmap(64, 3, split=4), LevelSample(scale=30, copies=3),
]


def sketch(df, ids, method, by=()):
    """With the id that plain Python can compute."""
    return build(df, ids, replace(method, id_how="md5_60"), by)


def ids(spark, n, start=0):
    return spark.range(start, start + n).select((F.col("id") % max(1, n // 2)).alias("x"), (F.col("id") % 3).cast("int").alias("g"))


def e_of(x) -> int:
    return int(hashlib.md5(str(x).encode()).hexdigest()[:15], 16)


def test_hash_parity(spark):
    h = family(1, 7)[0]
    got = spark.range(300).select("id", canonical_id("id").alias("e")).select(
        "id", "e", linear_hash(F.col("e"), h).alias("a"), linear_hash_decimal(F.col("e"), h).alias("b")
    ).collect()
    for r in got:
        assert r.e == e_of(r.id) and r.a == r.b == (h.a * r.e + h.b) % P
    edge = spark.createDataFrame([(0,), (1,), (8,), ((1 << 60) - 1,), (6,)], "h long").select(trailing_zeros(F.col("h")).alias("z"), trailing_ones(F.col("h")).alias("o")).collect()
    assert [tuple(r) for r in edge] == [(61, 0), (0, 1), (3, 0), (0, 60), (1, 0)]


def test_tuples_and_nulls(spark):
    df = spark.createDataFrame([("a", "bc"), ("ab", "c"), (None, "c"), ("a", "bc")], "x string, y string")
    got = df.select(canonical_id("x", "y").alias("e")).collect()
    assert got[0].e == got[3].e != got[1].e and got[2].e is None


def test_states_against_sets(spark):
    df = ids(spark, 800)
    es = [e_of(x) for x in range(400)]
    h = lambda f, e: (f.a * e + f.b) % P
    t0 = lambda v: 61 if v == 0 else (v & -v).bit_length() - 1
    f = family(1)[0]
    words: dict[int, int] = {}
    for e in es:
        p = h(f, e) % 512
        words[p // 60] = words.get(p // 60, 0) | 1 << p % 60
    assert {r.word: r.bits for r in sketch(df, "x", OccupancyBitmap(512)).state.collect()} == words
    pick, g = family(2)
    registers: dict[int, int] = {}
    for e in es:
        s = h(pick, e) % 32
        registers[s] = max(registers.get(s, 0), t0(h(g, e)) + 1)
    assert {r.slot: r.rank for r in sketch(df, "x", TrailRegisters(32)).state.collect()} == registers
    smallest = sorted(registers.get(s, 0) for s in range(32))[:22]
    want = 1.09295 * 22 * 2 ** (sum(smallest) / 22)
    assert sketch(df, "x", TrailRegisters(32, keep=0.7)).estimate().first()["estimate"] == pytest.approx(want)
    kept = sorted({h(f, e) for e in es})[:20]
    assert sorted(r.h for r in sketch(df, "x", KMinSample(scale=20)).state.collect()) == kept
    trails = {e: t0(h(pick, e)) for e in es}
    level = next(j for j in range(62) if sum(t >= j for t in trails.values()) <= 30)
    sample = sketch(df, "x", LevelSample(scale=30)).state.collect()
    assert {r.kept for r in sample} == {e for e, t in trails.items() if t >= level} and {r.level for r in sample} == {level}


@pytest.mark.parametrize("method", METHODS, ids=lambda m: m.describe()[:60])
def test_merge_equals_direct_build(spark, method):
    df = ids(spark, 900)
    direct = sketch(df, "x", method)
    parts = [sketch(df.where(F.pmod(F.xxhash64("x", "g"), F.lit(3)) == k), "x", method) for k in range(3)]
    merged = parts[2].merge(parts[0], parts[1], parts[0])
    key = lambda s: sorted(map(str, (tuple(r[c] for c in sorted(s.state.columns)) for r in s.state.collect())))
    assert key(merged) == key(direct)
    rolled = sketch(df, "x", method, ["g"]).roll_up(())
    assert key(rolled) == key(direct)
    assert rolled.estimate().first()["estimate"] == direct.estimate().first()["estimate"] > 0
    assert distinct_estimate(df.limit(0), "x", method).first()["estimate"] == 0
    assert distinct_estimate(df.where("x = 1"), "x", method, ["g"]).count() == 1
    one = distinct_estimate(df.where("x = 1"), "x", method).first()["estimate"]
    assert one < 60


def test_other_parameters_do_not_merge(spark):
    df = ids(spark, 10)
    with pytest.raises(ValueError):
        sketch(df, "x", OccupancyBitmap(512)).merge(sketch(df, "x", OccupancyBitmap(512, seed=2)))


def test_saved_states(spark, tmp_path):
    built = sketch(ids(spark, 100), "x", OccupancyBitmap(512), ["g"])
    built.save(str(tmp_path / "s"), ["g"])
    again = load(spark, str(tmp_path / "s"), OccupancyBitmap(512, id_how="md5_60"))
    assert sorted(map(tuple, again.estimate().select("g", "estimate").collect())) == sorted(map(tuple, built.estimate().select("g", "estimate").collect()))
    with pytest.raises(ValueError):
        load(spark, str(tmp_path / "s"), OccupancyBitmap(256))


def test_printed_exponent_doubles(spark):
    df = ids(spark, 4000)
    plain = distinct_estimate(df, "x", GeometricBitmap(64, averaged=True)).first()["estimate"]
    printed = distinct_estimate(df, "x", GeometricBitmap(64, averaged=True, as_printed=True)).first()["estimate"]
    assert printed == pytest.approx(2 * plain)


def test_saturation_and_halving(spark):
    df = ids(spark, 4000)
    full = distinct_estimate(df, "x", OccupancyBitmap(64)).first()
    assert full.saturated and full.estimate == pytest.approx(64 * math.log(128))
    big = sketch(df, "x", OccupancyBitmap(4096))
    half, state = big.method.halved(big.state, ())
    direct = sketch(df, "x", half).state
    assert sorted(map(tuple, state.select("word", "bits").collect())) == sorted(map(tuple, direct.select("word", "bits").collect()))
    assert estimate_chunks(merge_chunks(chunks(big.state, ()), ()), (), 4096).first()["estimate"] == pytest.approx(big.estimate().first()["estimate"])


def test_few_ids_are_exact(spark):
    df = ids(spark, 20)
    assert distinct_estimate(df, "x", KMinSample()).first()["estimate"] == 10
    assert distinct_estimate(df, "x", LevelSample()).first()["estimate"] == 10


def test_one_level_is_the_plain_bitmap(spark):
    df = ids(spark, 600)
    r = distinct_estimate(df, "x", MultiresBitmap(1024, 1)).first()
    assert r.base == 0 and r.estimate == pytest.approx(300, rel=0.1)


@pytest.mark.parametrize(
    "method", [LevelSample(scale=40), LevelSample(scale=40, copies=3), KMinSample(scale=50), KMinSample(scale=1500), KMinSample(scale=40, copies=3), KthMinAveraged(8, 6)],
    ids=lambda m: m.describe()[:90],
)
def test_bounded_samples_are_the_same(spark, method):
    """Updates dropped below the exchange change nothing, also where the bound must be loosened."""
    df = ids(spark, 20_000)
    rows = df.select(canonical_id("x", how=method.id_how).alias("_e"))
    columns = sorted(set(method.updates(rows, F.col("_e"), ()).columns))
    key = lambda state: sorted(map(tuple, state.select(columns).collect()))
    whole = method.fold(method.updates(rows, F.col("_e"), ()), ())
    assert key(build(df, "x", method).state) == key(whole)
    far_off = method.updates(rows, F.col("_e"), ())
    far_off = far_off.where(method.prefilter(1e9)).dropDuplicates()
    assert not method.proved(far_off)


def test_median_of_level_samples(spark):
    df = ids(spark, 20_000)
    one = [distinct_estimate(df, "x", LevelSample(scale=60, copies=k)).first()["estimate"] for k in (1, 9)]
    assert all(abs(n / 10_000 - 1) < 0.6 for n in one)


def test_rows_of_sampled_ids(spark):
    df = ids(spark, 3000)
    sampled = rows_of_sampled_ids(df, "x", LevelSample(scale=500), 2, F.col("g"))
    assert sampled.groupBy("x").count().agg(F.max("count")).first()[0] <= 2
    assert predicate_estimate(sampled, F.col("g") >= 0).first()["estimate"] == pytest.approx(1500, rel=0.3)


def test_exact_and_sampling(spark):
    df = ids(spark, 1000).unionByName(spark.createDataFrame([(None, 1)], "x long, g int"))
    assert exact_distinct(df, ["x", "g"]).first() == (500, 3)
    assert exact_sorted(df, "x").first()["n"] == 500
    part = row_sample(df.where("x IS NOT NULL"), ["x", "g"], 500)
    assert scale_up(part, "x", 0.5).first()["estimate"] >= root_scale(part, "x", 0.5).first()["estimate"] > 0


@pytest.mark.parametrize(
    "method, error",
    [
        (lambda s: OccupancyBitmap(2048, seed=s, id_how="xx64"), 0.0508),
        (lambda s: TrailRegisters(256, seed=s, id_how="xx64"), 0.081),
        (lambda s: TrailRegisters(256, keep=0.7, seed=s, id_how="xx64"), 0.066),
        (lambda s: GeometricBitmap(256, averaged=True, seed=s, id_how="xx64"), 0.049),
        (lambda s: KMinSample(scale=256, seed=s, id_how="xx64"), 0.0625),
        (lambda s: MultiresBitmap(512, 4, seed=s, id_how="xx64"), 0.034),
    ],
)
def test_errors_follow_theory(spark, method, error):
    df = spark.range(10_000).select("id").cache()
    seen = [distinct_estimate(df, "id", method(s)).first()["estimate"] / 10_000 - 1 for s in range(1, 13)]
    assert abs(statistics.mean(seen)) < 3 * error / math.sqrt(12) + 0.01
    assert statistics.pstdev(seen) < 2 * error


def test_plans(spark, sf):
    rows = spark.read.parquet(f"{sf}/lineitem.parquet")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    for method in (OccupancyBitmap(512), GeometricBitmap(8), TrailRegisters(32), MinImage(4), MultiresBitmap(64, 4)):
        text = plan(sketch(rows, "l_orderkey", method).state)
        assert "HashAggregate" in text and "SortAggregate" not in text and "Python" not in text
        assert "ReadSchema: struct<l_orderkey:bigint>" in text
    assert "WindowGroupLimit" in plan(sketch(rows, "l_orderkey", KMinSample()).state)
