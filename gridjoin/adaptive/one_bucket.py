"""Adaptive one-bucket join: the matrix follows the sizes of both relations, rows move only where they must."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.functions import PRIME, mix
from gridjoin.sizing import best_dims


def shape(r: int, s: int, p: int, powers: bool = False) -> tuple[int, int]:
    """Rows and columns of the matrix of least load |R|/a + |S|/b; powers keeps to powers of two, so that changes halve and double."""
    if not powers:
        return best_dims({"r": (0,), "s": (1,)}, {"r": max(r, 1), "s": max(s, 1)}, p)  # type: ignore[return-value]
    top = p.bit_length() - 1
    options = [(1 << i, 1 << (top - i)) for i in range(top + 1)]
    return min(options, key=lambda d: (max(r, 1) / d[0] + max(s, 1) / d[1], d))


@dataclass
class Controller:
    """Decides when and how the matrix changes: once as many rows have come since the last decision as before it."""

    p: int
    powers: bool = True
    a: int = 0
    b: int = 0
    epoch: int = 0
    r: int = 0
    s: int = 0
    decided_at: int = 0
    log: list[dict] = field(default_factory=list)

    def __post_init__(self):
        if not self.a:
            self.a, self.b = shape(1, 1, self.p, self.powers)

    def due(self) -> bool:
        return self.r + self.s >= 2 * self.decided_at

    def batch(self, dr: int, ds: int) -> bool:
        """Counts a batch; True if the matrix changed."""
        self.r, self.s = self.r + dr, self.s + ds
        changed = False
        if self.due():
            new = shape(self.r, self.s, self.p, self.powers)
            self.decided_at = self.r + self.s
            if new != (self.a, self.b):
                moved = migration_volume((self.a, self.b), new, self.r, self.s)
                self.a, self.b = new
                self.epoch += 1
                changed = True
                self.log.append({"epoch": self.epoch, "a": self.a, "b": self.b, "r": self.r, "s": self.s, "moved": moved})
        return changed

    def distance(self) -> float:
        """Load now over the least possible load."""
        best = shape(self.r, self.s, self.p)
        load = lambda d: self.r / d[0] + self.s / d[1]
        return load((self.a, self.b)) / max(load(best), 1e-9)


def line(key, size: int):
    """Row or column of the matrix by the high digits of the mixed identity: halving the matrix merges neighbours."""
    return F.floor(mix(key) * size / F.lit(float(PRIME))).cast("int")


def migration_volume(old: tuple[int, int], new: tuple[int, int], r: int, s: int) -> int:
    """Copies that must be sent: rows that a cell needs now and did not hold. The other side only discards."""
    return int(r * max(0, new[1] - old[1])) if new[1] > old[1] else int(s * max(0, new[0] - old[0]))


def migration_plan(rows: DataFrame, key: str, old: int, new: int) -> DataFrame:
    """Rows whose line changes between sizes: line_from, line_to and the rows; the others stay where they are."""
    a, b = line(F.col(key), old), line(F.col(key), new)
    owner = F.floor(b * old / F.lit(float(new))).cast("int")
    return rows.withColumns({"line_from": a, "line_to": b}).where(owner != a)
