"""The functions for SQL users: scalar functions that Catalyst inlines, and a table function over lattice nodes."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from tallygrid.functions.hashing import P, WORD_BITS


def register(spark: SparkSession) -> None:
    """distinct_id(text), occ_place(id, a, b, m), occ_word, occ_bit, occ_estimate(ones, m), trail_zeros(h), lattice_nodes(day)."""
    for text in (
        "distinct_id(x STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(CAST(x AS BINARY)), 1, 15), 16, 10) AS BIGINT)",
        f"occ_place(e BIGINT, a BIGINT, b BIGINT, m BIGINT) RETURNS BIGINT RETURN CAST(((CAST(e AS DECIMAL(38,0)) * CAST(a AS DECIMAL(19,0)) + b) % {P}BD) % m AS BIGINT)",
        f"occ_word(p BIGINT) RETURNS BIGINT RETURN p div {WORD_BITS}",
        f"occ_bits(p BIGINT) RETURNS BIGINT RETURN shiftleft(1L, CAST(p % {WORD_BITS} AS INT))",
        "occ_estimate(ones BIGINT, m BIGINT) RETURNS DOUBLE RETURN -CAST(m AS DOUBLE) * ln(greatest(m - ones, 0.5D) / m)",
        "trail_zeros(h BIGINT) RETURNS INT RETURN CASE WHEN h = 0 THEN 61 ELSE CAST(bit_count((h & -h) - 1) AS INT) END",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udtf.register("lattice_nodes", LatticeNodes)


@udtf(returnType="time_level string, start string")
class LatticeNodes:
    """The time nodes a day (yyyy-mm-dd) belongs to."""

    def eval(self, day: str) -> Iterator[tuple[str, str | None]]:
        from datetime import date, timedelta

        d = date.fromisoformat(day)
        yield "day", day
        yield "week", (d - timedelta(days=d.weekday())).isoformat()
        yield "month", d.replace(day=1).isoformat()
        yield "year", d.replace(month=1, day=1).isoformat()
        yield "all", None
