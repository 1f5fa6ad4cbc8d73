"""The driver's contract: registered queries against their SQL on the smallest tables."""

from __future__ import annotations

from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from tallygrid.oracles import ORACLES
from tallygrid.queries import Q
from tallygrid.sources.tables import NAMES


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert set(Q) <= set(entry.queries())


def test_entry_runs(spark, sf):
    assert entry.entry(spark).count() == 30


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for name in NAMES:
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{Path(sf) / name}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql_twin(spark, sf, duck, name):
    df = Q[name](spark, sf)
    columns = sorted(df.columns)
    ours = sorted(str(tuple(_plain(r[c]) for c in columns)) for r in df.collect())
    result = duck.sql(ORACLES[name])
    assert sorted(result.columns) == columns
    at = [result.columns.index(c) for c in columns]
    theirs = sorted(str(tuple(_plain(r[k]) for k in at)) for r in result.fetchall())
    assert ours == theirs


def _plain(x):
    return f"{x:.9g}" if isinstance(x, float) else str(x)
