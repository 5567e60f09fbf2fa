"""Portable functions: the same integers in Spark and in SQL elsewhere."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2147483647
#: A multiplier for each axis: axes that hash equal keys must not hash them alike.
MULTIPLIERS = (48271, 69621, 16807, 39373, 742938285 % 100003, 62089911 % 99991)
SPREAD = 7919


def mix(key: Column, axis: int = 0) -> Column:
    """A number in [0, PRIME) for a bigint key; never overflows."""
    return F.pmod(F.pmod(key.cast("bigint"), F.lit(PRIME)) * MULTIPLIERS[axis % len(MULTIPLIERS)] + (11 + axis), F.lit(PRIME))


def coordinate(key: Column, size: int, axis: int = 0) -> Column:
    """Place on an axis of this size; high digits of the mixed key, since low ones of arithmetic progressions cluster."""
    return ((mix(key, axis) / SPREAD).cast("bigint") % size).cast("int")


def coordinate_sql(key: str, size: int, axis: int = 0) -> str:
    """The same in SQL for keys that are not negative."""
    return f"CAST(((({key} % {PRIME}) * {MULTIPLIERS[axis % len(MULTIPLIERS)]} + {11 + axis}) % {PRIME}) // {SPREAD} % {size} AS INTEGER)"


def string_key(value: Column, axis: int = 0) -> Column:
    """A bigint for keys of other types."""
    return F.xxhash64(value, F.lit(axis))
