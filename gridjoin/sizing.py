"""Axis sizes that minimise the load of a cell."""

from __future__ import annotations

from collections.abc import Callable
from itertools import product
from math import prod


def load(dims: tuple[int, ...], owners: dict[str, tuple[int, ...]], sizes: dict[str, float], shares: dict[tuple[int, str], Callable[[int], float]] | None = None) -> float:
    """Rows that the fullest cell receives: each relation divided along the axes it owns.

    shares gives, for a hash axis of a skewed key, the part of a relation in its fullest bucket at a given axis size.
    """
    out = 0.0
    for rel, axes in owners.items():
        part = 1.0
        for a in axes:
            part *= shares[a, rel](dims[a]) if shares and (a, rel) in shares else 1.0 / dims[a]
        out += sizes[rel] * part
    return out


def copies(dims: tuple[int, ...], owners: dict[str, tuple[int, ...]], rel: str) -> int:
    """How many cells receive each row of a relation."""
    return prod(d for a, d in enumerate(dims) if a not in owners[rel])


def routed(dims: tuple[int, ...], owners: dict[str, tuple[int, ...]], sizes: dict[str, float]) -> float:
    return sum(sizes[r] * copies(dims, owners, r) for r in owners)


def _shapes(axes: int, p: int):
    if axes == 1:
        for d in range(1, p + 1):
            yield (d,)
        return
    for d in range(1, p + 1):
        for rest in _shapes(axes - 1, p // d):
            yield (d, *rest)


def best_dims(owners: dict[str, tuple[int, ...]], sizes: dict[str, float], p: int, shares: dict | None = None) -> tuple[int, ...]:
    """Sizes with product at most p of least load; ties go to fewer cells, then to fewer routed rows.

    Exhaustive while that is cheap; for more axes or machines it starts at the continuous optimum's neighbourhood and descends.
    """
    k = 1 + max((a for axes in owners.values() for a in axes), default=-1)
    if not k:
        return ()
    key = lambda d: (round(load(d, owners, sizes, shares), 9), prod(d), routed(d, owners, sizes))
    if k <= 4 and p <= 512 or k <= 2 and p <= 1 << 16:
        return min(_shapes(k, p), key=key)
    side = max(1, int(p ** (1 / k)))
    best = min((d for d in product(*[sorted({1, side, side + 1})] * k) if prod(d) <= p), key=key)
    while True:
        near = set()
        for i in range(k):
            for f in (best[i] - 1, best[i] + 1, best[i] * 2, best[i] // 2):
                for j in range(k):
                    for g in {best[j], max(1, best[j] // 2), max(1, best[j] - 1), best[j] + 1}:
                        d = list(best)
                        d[i] = max(1, f)
                        if j != i:
                            d[j] = g
                        if prod(d) <= p:
                            near.add(tuple(d))
        new = min(near | {best}, key=key)
        if new == best:
            return best
        best = new
