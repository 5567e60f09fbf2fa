"""Run-time decisions from measured loads, and the operators that must adapt to keep up."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class SchemeController:
    """Recommends random placement once a batch is less even than the plan predicted."""

    measured_limit: float = 1.5
    predicted_limit: float = 1.1
    history: list[float] = field(default_factory=list)

    def decide(self, loads: list[int], predicted_skew: float = 1.0) -> str:
        """loads: rows per cell in one batch, idle cells included."""
        mean = sum(loads) / max(len(loads), 1)
        skew = max(loads, default=0) / mean if mean else 1.0
        self.history.append(skew)
        return "random" if skew > self.measured_limit and predicted_skew < self.predicted_limit else "keep"


@dataclass
class PeriodicRange:
    """Range partitioning readjusted every `period` batches to the rows of the batch before: always one change behind."""

    p: int
    period: int = 1
    ends: list[int] = field(default_factory=list)
    seen: int = 0

    def observe(self, batch: DataFrame, key: str) -> None:
        self.seen += 1
        if self.seen % self.period == 0:
            at = [i / self.p for i in range(1, self.p)]
            self.ends = list(batch.agg(F.percentile_approx(key, at, 1000)).first()[0] or [])

    def cell(self, key: str):
        if not self.ends:
            return F.lit(0)
        return F.size(F.filter(F.array(*(F.lit(e) for e in self.ends)), lambda e: e < F.col(key)))


def assign_parallelism(work: dict[str, float], budget: int) -> dict[str, int]:
    """Tasks for each component in proportion to its work, at least one each, no more than the budget in all."""
    total = sum(work.values()) or 1.0
    out = {c: max(1, -(-int(budget * w) // max(int(total), 1)) if total >= 1 else round(budget * w / total)) for c, w in work.items()}
    while sum(out.values()) > max(budget, len(out)):
        worst = max((c for c in out if out[c] > 1), key=lambda c: out[c] - budget * work[c] / total)
        out[worst] -= 1
    return out


def utilisation(work: dict[str, float], tasks: dict[str, int], capacity: float) -> dict[str, tuple[float, str]]:
    """Work over capacity of each component, and whether it is idle, overloaded or balanced."""
    out = {}
    for c, w in work.items():
        u = w / (tasks[c] * capacity)
        out[c] = (u, "idle" if u < 0.5 else "overloaded" if u > 0.9 else "balanced")
    return out
