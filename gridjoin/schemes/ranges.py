"""Two-way joins by range partitioning: bucket matrices tiled into rectangles of even work."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.routing import murmur_codes


@dataclass(frozen=True)
class Region:
    """Bucket pairs [r0, r1) x [s0, s1) that one cell joins."""

    r0: int
    r1: int
    s0: int
    s1: int
    weight: float


@dataclass(frozen=True)
class Band:
    """right - left lies in [low, high]; None leaves a side open."""

    low: int | None
    high: int | None

    def sql(self, left: str, right: str) -> str:
        parts = [f"{right} - {left} >= {self.low}" if self.low is not None else "", f"{right} - {left} <= {self.high}" if self.high is not None else ""]
        return " AND ".join(x for x in parts if x) or "TRUE"

    def candidate(self, l_min: int, l_max: int, r_min: int, r_max: int) -> bool:
        """Whether values of the two intervals can satisfy the predicate."""
        return (self.low is None or r_max - l_min >= self.low) and (self.high is None or r_min - l_max <= self.high)


def boundaries(df: DataFrame, key: str, buckets: int) -> list[int]:
    """Upper ends of equi-depth buckets, by a mergeable quantile sketch."""
    at = [i / buckets for i in range(1, buckets)]
    found = df.agg(F.percentile_approx(key, at, 10_000)).first()[0] if at else []
    return sorted(set(found or []))


def bucket_of(key: str, ends: list[int]):
    """Number of ends below the key: the bucket it belongs to."""
    if not ends:
        return F.lit(0)
    return F.size(F.filter(F.array(*(F.lit(e) for e in ends)), lambda e: e < F.col(key)))


def histogram(df: DataFrame, key: str, ends: list[int]) -> np.ndarray:
    """Rows, least and greatest key of each bucket."""
    rows = df.where(F.col(key).isNotNull()).groupBy(bucket_of(key, ends).alias("b")).agg(F.count("*").alias("n"), F.min(key).alias("lo"), F.max(key).alias("hi")).collect()
    out = np.zeros((len(ends) + 1, 3))
    for r in rows:
        out[r.b] = (r.n, r.lo, r.hi)
    return out


def candidates(left: np.ndarray, right: np.ndarray, band: Band) -> np.ndarray:
    """Bucket pairs that can have results; the others get no cell."""
    return np.array([[bool(a[0] and b[0]) and band.candidate(a[1], a[2], b[1], b[2]) for b in right] for a in left], bool).reshape(len(left), len(right))


def join_distribution(left: DataFrame, l_key: str, right: DataFrame, r_key: str, band: Band, l_ends: list[int], r_ends: list[int]) -> np.ndarray:
    """Results of each bucket pair: the counts per key of both sides meet, so the rows themselves are never joined.

    A band that is open on one side joins nearly everything, so there the counts of FINE times as many buckets meet on the
    driver: pairs of them that join wholly, or not at all, are exact, and of the others about half the pairs count.
    """
    if band.low is None and band.high is None:
        return np.outer(histogram(left, l_key, l_ends)[:, 0], histogram(right, r_key, r_ends)[:, 0])
    if band.low is None or band.high is None:
        return _open_distribution(left, l_key, right, r_key, band, l_ends, r_ends)
    some = left.where(F.col(l_key).isNotNull()).groupBy(F.col(l_key).alias("lk")).agg(F.count("*").alias("ln"))
    width = max(1, band.high - band.low)
    keys = right.groupBy(F.col(r_key).alias("rk")).agg(F.count("*").alias("rn")).withColumn("cell", F.floor(F.col("rk") / width))
    probes = some.withColumn("cell", F.explode(F.sequence(F.floor((F.col("lk") + band.low) / width), F.floor((F.col("lk") + band.high) / width))))
    hit = probes.join(keys, "cell").where(band.sql("lk", "rk"))
    rows = hit.groupBy(bucket_of("lk", l_ends).alias("u"), bucket_of("rk", r_ends).alias("v")).agg(F.sum(F.col("ln") * F.col("rn")).alias("n")).collect()
    out = np.zeros((len(l_ends) + 1, len(r_ends) + 1))
    for r in rows:
        out[r.u, r.v] = float(r.n)
    return out


FINE = 32


def _open_distribution(left: DataFrame, l_key: str, right: DataFrame, r_key: str, band: Band, l_ends: list[int], r_ends: list[int]) -> np.ndarray:
    def fine(df: DataFrame, key: str, ends: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """Rows, least and greatest key of fine buckets that respect the coarse ends, and the coarse bucket of each."""
        more = sorted({*boundaries(df, key, FINE * (len(ends) + 1)), *ends})
        rows = histogram(df, key, more)
        rows = rows[rows[:, 0] > 0]
        return rows, np.searchsorted(ends, rows[:, 1], side="left") if ends else np.zeros(len(rows), int)

    (a, au), (b, bv) = fine(left, l_key, l_ends), fine(right, r_key, r_ends)
    out = np.zeros((len(l_ends) + 1, len(r_ends) + 1))
    if not len(a) or not len(b):
        return out
    if band.low is not None:  # right - left >= low
        every, some = b[None, :, 1] - a[:, None, 2] >= band.low, b[None, :, 2] - a[:, None, 1] >= band.low
    else:
        every, some = b[None, :, 2] - a[:, None, 1] <= band.high, b[None, :, 1] - a[:, None, 2] <= band.high
    share = np.where(every, 1.0, np.where(some, 0.5, 0.0)) * a[:, None, 0] * b[None, :, 0]
    np.add.at(out, (au[:, None], bv[None, :]), share)
    return out


class _Weights:
    """Weights of rectangles from prefix sums."""

    def __init__(self, rows: np.ndarray, columns: np.ndarray, results: np.ndarray, mask: np.ndarray, w_in: float, w_out: float):
        self.mask, self.w_in, self.w_out = mask, w_in, w_out
        self.r, self.c = np.concatenate([[0], np.cumsum(rows)]), np.concatenate([[0], np.cumsum(columns)])
        self.o = np.zeros((len(rows) + 1, len(columns) + 1))
        self.o[1:, 1:] = (results * mask).cumsum(0).cumsum(1)
        self.m = np.zeros_like(self.o)
        self.m[1:, 1:] = mask.cumsum(0).cumsum(1)

    def any(self, a: int, b: int, c: int, d: int) -> bool:
        return self.m[b, d] - self.m[a, d] - self.m[b, c] + self.m[a, c] > 0

    def shrink(self, a: int, b: int, c: int, d: int) -> tuple[int, int, int, int] | None:
        if not self.any(a, b, c, d):
            return None
        part = self.mask[a:b, c:d]
        rows, columns = np.flatnonzero(part.any(1)), np.flatnonzero(part.any(0))
        return a + int(rows[0]), a + int(rows[-1]) + 1, c + int(columns[0]), c + int(columns[-1]) + 1

    def __call__(self, a: int, b: int, c: int, d: int) -> float:
        out = self.o[b, d] - self.o[a, d] - self.o[b, c] + self.o[a, c]
        return self.w_in * (self.r[b] - self.r[a] + self.c[d] - self.c[c]) + self.w_out * out


def tile(rows: np.ndarray, columns: np.ndarray, results: np.ndarray, mask: np.ndarray, p: int, w_in: float = 1.0, w_out: float = 1.0) -> list[Region]:
    """At most p disjoint rectangles that cover the candidates, their greatest weight as small as recursive cuts allow."""
    weight = _Weights(rows, columns, results, mask, w_in, w_out)

    def cover(limit: float) -> list[Region] | None:
        out: list[Region] = []
        todo = [(0, len(rows), 0, len(columns))]
        while todo:
            box = weight.shrink(*todo.pop())
            if box is None:
                continue
            a, b, c, d = box
            w = weight(*box)
            if w <= limit or (b - a == 1 and d - c == 1):
                out.append(Region(*box, float(w)))
                if len(out) > p:
                    return None
                continue
            cuts = [((a, k, c, d), (k, b, c, d)) for k in range(a + 1, b)] + [((a, b, c, k), (a, b, k, d)) for k in range(c + 1, d)]
            sized = []
            for x, y in cuts:
                parts = [weight.shrink(*x), weight.shrink(*y)]
                sized.append((max(weight(*q) for q in parts if q), sum(weight(*q) for q in parts if q), x, y))
            _, _, x, y = min(sized, key=lambda s: s[:2])
            todo += [x, y]
        return out

    if not mask.any():
        return []
    high = max(weight(0, len(rows), 0, len(columns)), 1e-9)
    best, low = cover(high) or [], 0.0
    for _ in range(24):
        mid = (low + high) / 2
        got = cover(mid)
        if got is None:
            low = mid
        else:
            best, high = got, mid
    return best


class MBucket:
    """Rectangles bound the input of a cell only, so results may pile up in one."""

    w_out = 0.0

    @classmethod
    def plan(cls, left: DataFrame, l_key: str, right: DataFrame, r_key: str, band: Band, p: int, buckets: int = 48) -> RangePlan:
        l_ends, r_ends = boundaries(left, l_key, buckets), boundaries(right, r_key, buckets)
        a, b = histogram(left, l_key, l_ends), histogram(right, r_key, r_ends)
        mask = candidates(a, b, band)
        results = join_distribution(left, l_key, right, r_key, band, l_ends, r_ends) if cls.w_out else np.zeros(mask.shape)
        return RangePlan(l_key, r_key, band, l_ends, r_ends, tile(a[:, 0], b[:, 0], results, mask, p, 1.0, cls.w_out), results, mask)


class EquiWeight(MBucket):
    """Rectangles bound input and results together."""

    w_out = 1.0


@dataclass(frozen=True)
class RangePlan:
    l_key: str
    r_key: str
    band: Band
    l_ends: list[int]
    r_ends: list[int]
    regions: list[Region]
    results: np.ndarray
    mask: np.ndarray

    def _routed(self, df: DataFrame, key: str, ends: list[int], side: int) -> DataFrame:
        spans = [(r.r0, r.r1) if side == 0 else (r.s0, r.s1) for r in self.regions]
        cells = [[i for i, (a, b) in enumerate(spans) if a <= k < b] for k in range(len(ends) + 1)]
        table = F.array(*(F.array(*(F.lit(c) for c in own)).cast("array<int>") for own in cells))
        return df.where(F.col(key).isNotNull()).withColumn("cell", F.explode(F.element_at(table, bucket_of(key, ends) + 1)))

    def join(self, left: DataFrame, right: DataFrame, keep_cell: bool = False) -> DataFrame:
        """Results; a bucket pair lies in one region, so none is produced twice. Regions are partitions of their own: each side is
        shuffled once, by the region's code (inputs must be read through session.cube_session(spark, len(plan.regions)), else
        Spark shuffles anew). Inside a region, keys meet in strips as wide as the band, so no region compares all its pairs."""
        p = max(len(self.regions), 1)
        codes = F.array(*(F.lit(c) for c in murmur_codes(p)))
        a, b = self._routed(left, self.l_key, self.l_ends, 0), self._routed(right, self.r_key, self.r_ends, 1)
        a, b = (x.withColumn("region", F.element_at(codes, F.col("cell") + 1)).drop("cell") for x in (a, b))
        on = ["region"]
        if self.band.low is not None and self.band.high is not None:
            width = max(1, self.band.high - self.band.low)
            a = a.withColumn("strip", F.explode(F.sequence(F.floor((F.col(self.l_key) + self.band.low) / width), F.floor((F.col(self.l_key) + self.band.high) / width))))
            b = b.withColumn("strip", F.floor(F.col(self.r_key) / width))
            on.append("strip")
        out = a.repartition(p, "region").join(b.repartition(p, "region").hint("merge"), on).where(self.band.sql(self.l_key, self.r_key))
        return out.drop(*on[1:]) if keep_cell else out.drop(*on)

    def greatest_output(self, results: np.ndarray | None = None) -> float:
        """Results of the fullest region."""
        results = self.results if results is None else results
        return max((float((results * self.mask)[r.r0 : r.r1, r.s0 : r.s1].sum()) for r in self.regions), default=0.0)
