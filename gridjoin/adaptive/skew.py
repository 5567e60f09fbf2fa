"""Deciding whether a join key is free of skew."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Verdict:
    skew_free: bool
    reason: str


def top_frequency(df: DataFrame, key: str) -> tuple[int, int]:
    """Rows, and rows of the most frequent key; counted with partial sums, one row per key and task shuffled."""
    row = df.where(F.col(key).isNotNull()).groupBy(key).count().agg(F.coalesce(F.sum("count"), F.lit(0)), F.coalesce(F.max("count"), F.lit(0))).first()
    return int(row[0]), int(row[1])


def skew_verdict(df: DataFrame, key: str, axis: int, theta: float = 1.0, unique: bool = False, zipfian: bool = False) -> Verdict:
    """A declared unique key cannot be skewed, a declared zipfian one is; otherwise a key is free of skew if its most frequent
    value is no more than theta times what a bucket of an axis of this size receives on average."""
    if unique:
        return Verdict(True, "unique")
    if zipfian:
        return Verdict(False, "declared zipfian")
    n, top = top_frequency(df, key)
    if top <= 1:
        return Verdict(True, "no value repeats")
    return Verdict(top <= theta * n / axis, f"most frequent value has {top} of {n} rows")


def check_independence(df: DataFrame, y: str, z: str) -> float:
    """Distinct (y, z) pairs over distinct y; near 1 if y determines z, when hashing y no longer looks random to z's relation."""
    row = df.where(F.col(y).isNotNull()).groupBy(y).agg(F.countDistinct(z).alias("k")).agg(F.sum("k"), F.count("*")).first()
    return float(row[0] or 0) / max(int(row[1]), 1)
