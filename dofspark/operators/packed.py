"""Triples in 128 bits: 50 for the subject, 28 for the predicate, 50 for the object, as two longs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Widths of the fields.
SUBJECT, PREDICATE, OBJECT = 50, 28, 50
HIGH_P = 14  # predicate bits in the high word
LOW_P = PREDICATE - HIGH_P


def _mask(bits: int) -> int:
    return (1 << bits) - 1


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def pack(df: DataFrame) -> DataFrame:
    """hi: subject and the predicate's upper bits; lo: its lower bits and the object. Numbers over a field are refused."""
    fits = (F.shiftrightunsigned("s", SUBJECT) == 0) & (F.shiftrightunsigned(F.col("p").cast("long"), PREDICATE) == 0) & (F.shiftrightunsigned("o", OBJECT) == 0)
    p = F.col("p").cast("long")
    hi = F.shiftleft("s", HIGH_P).bitwiseOR(F.shiftright(p, LOW_P))
    lo = F.shiftleft(p.bitwiseAND(F.lit(_mask(LOW_P))), OBJECT).bitwiseOR(F.col("o"))
    checked = F.when(fits, hi).otherwise(F.raise_error(F.lit("a number is too large for its field")).cast("long"))
    return df.select(checked.alias("hi"), lo.alias("lo"))


def unpack(df: DataFrame) -> DataFrame:
    p = F.shiftleft(F.col("hi").bitwiseAND(F.lit(_mask(HIGH_P))), LOW_P).bitwiseOR(F.shiftrightunsigned("lo", OBJECT))
    return df.select(F.shiftrightunsigned("hi", HIGH_P).alias("s"), p.cast("int").alias("p"), F.col("lo").bitwiseAND(F.lit(_mask(OBJECT))).alias("o"))


def search(s: int | None = None, p: int | None = None, o: int | None = None) -> tuple[int, int, int, int]:
    """(mask, pattern) of both words; a free role has no bits in the mask."""
    mask = (_mask(SUBJECT) << PREDICATE + OBJECT if s is not None else 0) | (_mask(PREDICATE) << OBJECT if p is not None else 0) | (_mask(OBJECT) if o is not None else 0)
    want = (s or 0) << PREDICATE + OBJECT | (p or 0) << OBJECT | (o or 0)
    return _signed(mask >> 64), _signed(want >> 64), _signed(mask & _mask(64)), _signed(want & _mask(64))


def packed_scan(df: DataFrame, s: int | None = None, p: int | None = None, o: int | None = None) -> DataFrame:
    """Rows of a packed tensor that agree with all given numbers: one masked comparison for each word."""
    mh, wh, ml, wl = search(s, p, o)
    return df.where((F.col("hi").bitwiseAND(F.lit(mh)) == wh) & (F.col("lo").bitwiseAND(F.lit(ml)) == wl))
