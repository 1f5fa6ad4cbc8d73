"""Canonical ids, hash families and bit tricks, all as column expressions.

Ids are scrambled before anything else: on dense integers a linear hash is an
arithmetic progression, and bitmaps filled by it are off by tens of percent.
"""

from __future__ import annotations

import random
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The hash range: a Mersenne prime, so that reduction is a fold.
P = (1 << 61) - 1
ID_BITS = 60
WORD_BITS = 60
_LIMB = 31
_LOW = (1 << _LIMB) - 1


def _text(column: Column) -> Column:
    return column.cast("string")


def canonical_id(*columns: str | Column, how: str = "md5_60") -> Column:
    """A non-negative 60-bit id of one column or a tuple; null if any part is.

    ``md5_60`` reads 15 hex digits of the md5 of the text form (SQL elsewhere
    gives the same); ``xx64`` is cheaper; ``identity`` takes integers as they are.
    """
    cols = [F.col(c) if isinstance(c, str) else c for c in columns]
    some_null = cols[0].isNull()
    for c in cols[1:]:
        some_null = some_null | c.isNull()
    if how == "identity":
        if len(cols) > 1:
            raise ValueError("a tuple has no identity id")
        return cols[0].cast("long").bitwiseAND(F.lit((1 << ID_BITS) - 1))
    if how == "xx64":
        return F.when(~some_null, F.xxhash64(*cols).bitwiseAND(F.lit((1 << ID_BITS) - 1)))
    if how != "md5_60":
        raise ValueError(f"unknown id function {how}")
    if len(cols) == 1:
        text = _text(cols[0])
    else:  # lengths first, so that ('a', 'bc') and ('ab', 'c') differ
        parts = [x for c in cols for x in (F.length(_text(c)).cast("string"), F.lit(":"), _text(c))]
        text = F.concat(*parts)
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def reduce_domain(h: Column, bits: int = 32) -> Column:
    return h.bitwiseAND(F.lit((1 << bits) - 1))


@dataclass(frozen=True)
class Linear:
    """(a e + b) mod P."""

    a: int
    b: int


def family(copies: int, seed: int = 1, weak: bool = False) -> list[Linear]:
    """``copies`` linear hashes; ``weak`` ones have small coefficients."""
    rng = random.Random(seed)
    top = 1 << 10 if weak else P
    return [Linear(rng.randrange(1, top), rng.randrange(top)) for _ in range(copies)]


def linear_hash(e: Column, h: Linear) -> Column:
    """(a e + b) mod P for a 60-bit e, in 64-bit limbs that never overflow."""
    return _linear(e, F.lit(h.a >> _LIMB), F.lit(h.a & _LOW), F.lit(h.b))


def coefficients(hashes: Sequence[Linear]) -> Column:
    """An array of (a1, a0, b), the limbs of a and the constant: one literal however many hashes there are."""
    told = ",".join(f'{{"a1":{h.a >> _LIMB},"a0":{h.a & _LOW},"b":{h.b}}}' for h in hashes)
    return F.from_json(F.lit(f"[{told}]"), "array<struct<a1:bigint,a0:bigint,b:bigint>>")


def limb_hash(e: Column, f: Column) -> Column:
    """The linear hash whose coefficients are an entry of ``coefficients``."""
    return _linear(e, f["a1"], f["a0"], f["b"])


def spread(rows: DataFrame, e: Column, hashes: Sequence[Linear] | Column, keep: Sequence[str]) -> DataFrame:
    """``keep``, slot and h: one row per row and hash, by one expression whatever the number of hashes."""
    limbs = hashes if isinstance(hashes, Column) else coefficients(hashes)
    each = rows.select(*keep, e.alias("_e"), F.posexplode(limbs).alias("slot", "f"))
    return each.select(*keep, "slot", limb_hash(F.col("_e"), F.col("f")).alias("h"))


def linear_hash_columns(e: Column, a: Column, b: Column) -> Column:
    """The same with coefficients from columns, for copies as rows."""
    return _linear(e, F.shiftright(a, _LIMB), a.bitwiseAND(F.lit(_LOW)), b)


def _linear(e: Column, a1: Column, a0: Column, b: Column) -> Column:
    a1, a0, b = a1.cast("long"), a0.cast("long"), b.cast("long")
    e1, e0 = F.shiftright(e, _LIMB), e.bitwiseAND(F.lit(_LOW))
    middle = a1 * e0 + a0 * e1
    total = (
        a1 * e1 * 2
        + F.shiftright(middle, 30)
        + F.shiftleft(middle.bitwiseAND(F.lit((1 << 30) - 1)), _LIMB)
        + a0 * e0 % F.lit(P)
        + b
    )
    return total % F.lit(P)


def linear_hash_decimal(e: Column, h: Linear) -> Column:
    """The same by decimals: slower, a cross-check."""
    d = "decimal(38,0)"
    return ((e.cast(d) * F.lit(h.a).cast("decimal(19,0)") + F.lit(h.b).cast("decimal(19,0)")) % F.lit(P).cast("decimal(19,0)")).cast("long")


def mixing_hash(e: Column, seed: int) -> Column:
    """61 bits of a mixing hash: the ideal the analyses assume."""
    return F.xxhash64(e, F.lit(seed)).bitwiseAND(F.lit(P))


def trailing_zeros(h: Column, width: int = 61) -> Column:
    return F.when(h == 0, F.lit(width)).otherwise(F.bit_count(h.bitwiseAND(-h) - 1)).cast("int")


def trailing_ones(bits: Column) -> Column:
    """Place of the lowest zero bit, for words below 2^62."""
    return F.bit_count(F.shiftright(bits.bitwiseXOR(bits + 1), 1)).cast("int")


def bucket(h: Column, m: int) -> Column:
    return F.pmod(h, F.lit(m).cast("long"))


def geometric_bucket(h: Column, most: int = 61) -> Column:
    """Bucket b with chance 2^-(b + 1)."""
    return F.least(trailing_zeros(h), F.lit(most))


def split_hash(h: Column, slots: int) -> tuple[Column, Column]:
    """One hash in two: the low bits pick one of ``slots`` (a power of two), the others stay a uniform value."""
    if slots & (slots - 1):
        raise ValueError("bits of one hash pick from a power of two")
    return h.bitwiseAND(F.lit(slots - 1)), F.shiftright(h, slots.bit_length() - 1)


def unit_interval(h: Column) -> Column:
    return (h + 1).cast("double") / float(P)


def one_bit(place: Column) -> Column:
    """A word with one bit set."""
    return F.call_function("shiftleft", F.lit(1).cast("long"), place.cast("int"))
