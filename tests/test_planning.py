"""The published constants, and the corrected ones where a printed formula contradicts its use."""

from __future__ import annotations

from collections import Counter

import pytest

from tallygrid.plans import planning as p
from tallygrid.queries import Q


def test_published_operating_points():
    assert p.space_for_error("geometric_averaged", 1e-3, id_bits=128) / 8 == 9_734_400
    assert 4 * 1_102_500 / 8 == 551_250
    assert p.register_bits(1.5e6, 1_102_500) == 2  # four are printed
    assert p.occupancy_stderr(1.5e6, 1.5e6 / (551_250 * 8)) == pytest.approx(3.5694e-4, rel=1e-4)
    m = p.occupancy_params(1.5e6, 1e-3)
    assert 1.5e6 / m == pytest.approx(1.6188, rel=1e-3) and m / 8 == pytest.approx(115_828, rel=1e-3)


def test_signature_break_even_printed_and_derived():
    assert p.signature_break_even(printed=True) == pytest.approx((7.275, 0.2141), rel=1e-3)
    assert p.signature_break_even() == pytest.approx((11_825.6, 5.31e-3), rel=1e-3)


def test_best_load_and_ladder():
    assert p.best_multires_load() == pytest.approx(1.9491, abs=1e-4)
    assert p.multires_stderr(1, 1.9491) == pytest.approx(0.7665, abs=1e-3)
    assert [round(x[2], 2) for x in p.ladder(1000)] == [9.4, 4.7, 3.13, 2.35, 1.88, 1.57, 1.34, 1.18, 1.04, 0.94]
    errors = [p.occupancy_stderr(p.PAPER_N, x[2]) for x in p.ladder(p.PAPER_N)]
    assert errors[0] == pytest.approx(2.585e-2, rel=1e-3) and errors[-1] == pytest.approx(5.853e-4, rel=1e-3)


def test_multires_degenerates_to_one_level():
    levels = [p.plan_multires_for_space(p.PAPER_N, kb * 8192).levels for kb in p.LADDER_KB]
    assert levels[0] > 1 and levels[-1] == 1 and levels == sorted(levels, reverse=True)
    assert levels[1] == 2 and set(levels[3:]) == {1}  # as published: two at 50 KB, one from 100 KB
    for kb in p.LADDER_KB:
        plan = p.plan_multires_for_space(p.PAPER_N, kb * 8192)
        assert plan.bits == (plan.levels - 1) * plan.m + plan.m_last == kb * 8192 or plan.levels == 1


def test_bounds():
    assert p.chebyshev_lower(0.5, 0.25) == 0.25
    assert p.chebyshev_lower(0.5, 0.2, one_sided=True) == pytest.approx(0.25)
    assert p.copies_for_failure(0.1) % 2 == 1
    with pytest.raises(ValueError):
        p.occupancy_stderr(100, 12.5)
    for method in ("occupancy", "registers", "geometric_averaged", "k_min", "kth_min", "level_sample", "geometric_copies", "multires"):
        params = p.params_for_space(method, 25 * 1024)
        assert p.space_bits(method, **params) <= 25 * 8192
    assert p.params_for_space("geometric_copies", 25_000) == {"copies": 1250}


@pytest.mark.parametrize("name", ["space_table", "reduction_effect", "multires_degenerates", "load_error"])
def test_closed_forms_follow_the_given_tables(spark, sf, tmp_path, name):
    """Twice the orders and users, of other keys, change what the tables' sizes decide."""
    for kind in ("orders", "events"):
        rows = spark.read.parquet(f"{sf}/{kind}.parquet")
        again = rows.withColumns({c: rows[c] + 10_000_000 for c in ("o_orderkey", "o_custkey", "user_id") if c in rows.columns})
        rows.unionByName(again).write.parquet(str(tmp_path / f"{kind}.parquet"))
    once, twice = (Counter(map(str, Q[name](spark, d).collect())) for d in (sf, str(tmp_path)))
    assert once.total() == twice.total() and once != twice
