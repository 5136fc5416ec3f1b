"""Lane masks: which lanes of a cohort own an element or take a step.

Up to 64 lanes are the bits of one BIGINT; wider cohorts use an array of such words.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def full(width: int) -> int:
    """All lanes of a cohort of up to 64, as a signed 64-bit number."""
    return -1 if width >= 64 else (1 << width) - 1


def bit(lane: int) -> int:
    return -(1 << 63) if lane == 63 else 1 << lane


def _shift(value: int, by: Column) -> Column:
    return F.call_function("shiftleft", F.lit(value).cast("long"), by.cast("int"))


def mask_from_born(born: Column, first: int = 0, width: int = 64) -> Column:
    """Lanes from ``born`` on. Shifts count modulo 64 on the JVM, hence the case of nothing left."""
    k = F.greatest(born.cast("int") - first, F.lit(0))
    return F.when(k >= width, F.lit(0)).otherwise(_shift(-1, k).bitwiseAND(F.lit(full(width)).cast("long"))).cast("long")


def _below(k: Column, width: int) -> Column:
    """Lanes before k, k from 0 to width."""
    return F.when(k >= width, F.lit(full(width)).cast("long")).when(k <= 0, F.lit(0).cast("long")).otherwise(F.bitwise_not(_shift(-1, k)))


def mask_from_span(lo: Column, hi: Column, first: int = 0, width: int = 64) -> Column:
    """Lanes of snapshots lo to hi-1: what lies before hi without what lies before lo."""
    return minus(_below(hi - first, width), _below(lo - first, width))


def mask_from_list(snaps: Column, first: int = 0, width: int = 64) -> Column:
    """Lanes of a list of snapshot ordinals."""
    mine = F.filter(snaps, lambda s: (s >= first) & (s < first + width))
    return F.aggregate(mine, F.lit(0).cast("long"), lambda m, s: m.bitwiseOR(_shift(1, s - first)))


def and_(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b)


def or_(a: Column, b: Column) -> Column:
    return a.bitwiseOR(b)


def minus(a: Column, b: Column) -> Column:
    return a.bitwiseAND(F.bitwise_not(b))


def is_empty(a: Column) -> Column:
    return a == F.lit(0)


def size(a: Column) -> Column:
    return F.bit_count(a)


def has(a: Column, lane: int) -> Column:
    return a.bitwiseAND(F.lit(bit(lane)).cast("long")) != F.lit(0)


def members(a: Column, width: int = 64) -> Column:
    """The lanes of a mask, ascending."""
    return F.filter(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.getbit(a, i) == 1)


def explode_lanes(df: DataFrame, mask: str = "mask", width: int = 64, name: str = "snap", first: int = 0) -> DataFrame:
    """One row for each lane of each row's mask."""
    return df.withColumn(name, F.explode(members(F.col(mask), width))).withColumn(name, (F.col(name) + first).cast("int")).drop(mask)


def words_from_born(born: Column, first: int, width: int) -> Column:
    """Masks of more than 64 lanes: one word for each 64 lanes."""
    return F.array(*[mask_from_born(born, first + at, min(64, width - at)) for at in range(0, width, 64)])


def words_and(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))


def words_or(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseOR(y))


def words_size(a: Column) -> Column:
    return F.aggregate(a, F.lit(0), lambda n, w: n + F.bit_count(w))


def words_members(a: Column, width: int) -> Column:
    return F.filter(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.getbit(F.element_at(a, (F.floor(i / 64) + 1).cast("int")), (i % 64).cast("int")) == 1)
