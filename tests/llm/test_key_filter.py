"""The filter before joins by key: what it lets through wrongly changes no result."""

from __future__ import annotations

import pytest

from tallygrid.llm import shared


@pytest.mark.parametrize("bits", [64, shared.FILTER_BITS])
def test_rows_without_the_keys(spark, monkeypatch, bits):
    monkeypatch.setattr(shared, "FILTER_BITS", bits)
    rows = shared.materialize(spark.createDataFrame([*((k, f"t{k}") for k in range(200)), (None, "none")], "k long, text string"), "test-rows")
    keys = shared.materialize(spark.createDataFrame([(k,) for k in range(0, 200, 3)], "k long"), "test-keys")
    got = {r.k: r.text for r in shared.without_keys(rows, keys, "k").collect()}
    assert got == {None: "none"} | {k: f"t{k}" for k in range(200) if k % 3}
    assert {r.k for r in shared.only_maybe(rows, keys, "k").collect()} >= set(range(0, 200, 3))
    none = shared.materialize(keys.where("k < 0"), "test-keys")
    assert shared.without_keys(rows, none, "k").count() == 201
