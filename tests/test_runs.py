"""States of many runs at many spaces, filled in arrays: the same rows as updates and folds."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tallygrid import experiments
from tallygrid.operators import runs
from tallygrid.operators.geometric import GeometricBitmap
from tallygrid.operators.interval import KthMinAveraged
from tallygrid.operators.level_sample import LevelSample
from tallygrid.operators.multires import MultiresBitmap
from tallygrid.operators.occupancy import OccupancyBitmap
from tallygrid.operators.registers import TrailRegisters

SPACES = {
    "occupancy": {25: OccupancyBitmap(61), 50: OccupancyBitmap(4_000)},
    "multires": {25: MultiresBitmap(100, 3, 150), 50: MultiresBitmap(500, 1)},
    "registers": {25: TrailRegisters(7), 50: TrailRegisters(900, cap=4)},
    "geometric_averaged": {25: GeometricBitmap(5, averaged=True), 50: GeometricBitmap(3_000, averaged=True)},
    "kth_min": {25: KthMinAveraged(2, 5), 50: KthMinAveraged(800, 3)},
    "level_sample": {25: LevelSample(1, scale=10), 50: LevelSample(1, scale=100), 75: LevelSample(1, scale=9_000)},
}


@pytest.mark.parametrize("name", SPACES)
def test_states_equal_updates_and_folds(spark, name, monkeypatch):
    monkeypatch.setattr(runs, "PACKED", 300)
    some = F.xxhash64("id").bitwiseAND(F.lit((1 << 60) - 1))
    ids = spark.range(2_000, numPartitions=3).select(some.alias("_e"))
    ids = ids.unionByName(ids.limit(700)).unionByName(spark.sql("select 0L _e union all select null"))  # repeats, and null
    got = runs.space_states(ids, SPACES[name], [4, 9])
    real = ids.where("_e IS NOT NULL")
    for kb, method in SPACES[name].items():
        here = got.where(F.col("space_kb") == kb).drop("space_kb")
        wanted = experiments.run_states(real, method, [4, 9])
        assert [(f.name, f.dataType) for f in here.schema] == [(f.name, f.dataType) for f in wanted.schema]
        assert sorted(map(tuple, here.collect())) == sorted(map(tuple, wanted.collect()))
    assert not runs.space_states(real.where("false"), SPACES[name], [4, 9]).count()


def test_a_compared_method_is_hashed_once_a_run(spark, monkeypatch):
    ids = spark.range(9_000).select(F.xxhash64("id").bitwiseAND(F.lit((1 << 32) - 1)).alias("_e"))
    monkeypatch.setattr(experiments, "run_states", None)  # an update per id, run and space takes minutes on 900,000 ids
    for name in experiments.COMPARED:
        if name != "geometric_copies":
            assert experiments.run_estimates(ids, 9_000, name, [25, 250], [1, 2]).count() == 4


def test_timed_runs_are_filled_in_arrays(spark, sf, monkeypatch):
    real, seen = experiments.run_states, []
    monkeypatch.setattr(experiments, "run_states", lambda rows, method, seeds: seen.append(method) or real(rows, method, seeds))
    monkeypatch.setattr(experiments.planning, "LADDER_KB", (25, 250))
    got = experiments.run_times(spark, sf, runs=2).collect()
    assert [(r.method, r.space_kb) for r in got] == [(m, kb) for m in experiments.COMPARED for kb in (25, 250)]
    assert seen and all(isinstance(m, GeometricBitmap) and not m.averaged for m in seen)
