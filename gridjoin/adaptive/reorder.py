"""A pipeline of two-way joins over a chain of three relations that changes its order while it runs."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.operators.scans import scratch


@dataclass
class ReorderingJoin:
    """R(y) - S(y, z) - T(z), arriving in batches. One of R-S and S-T is kept as a table; if the other would be smaller by now, it is
    built from the stored relations and takes its place. Results of a batch are the change of the whole join.

    keys: columns y of R, y and z of S, z of T. Stored relations, intermediates and results are tables in the shared folder, one
    folder for each batch, so a batch that is run again replaces what it wrote.
    """

    spark: SparkSession
    keys: tuple[str, str, str, str]
    adaptive: bool = True
    order: str = "rs"
    log: list[tuple[int, str, int, int, int]] = field(default_factory=list)

    def __post_init__(self):
        self.path = scratch(self.spark, "reorder")
        self.batches, self.kept = 0, []
        self.schemas = {}

    def _write(self, df: DataFrame, name: str) -> str:
        path = f"{self.path}/{name}"
        df.write.mode("overwrite").parquet(path)
        return path

    def _base(self, rel: str, upto: int) -> DataFrame:
        """Rows of a relation from the first `upto` batches."""
        reader = self.spark.read.schema(self.schemas[rel])
        return reader.parquet(*(f"{self.path}/{rel}{i}" for i in range(upto))) if upto else self.spark.createDataFrame([], self.schemas[rel])

    def _pair(self, order: str, left: DataFrame, s: DataFrame) -> DataFrame:
        """R-S or S-T; left is R or T."""
        y, sy, sz, z = self.keys
        return s.join(left, F.col(y) == F.col(sy)) if order == "rs" else s.join(left, F.col(sz) == F.col(z))

    def _size(self, order: str) -> int:
        """Rows that an intermediate relation would have, from counts per key of both sides."""
        y, sy, sz, z = self.keys
        rel, mine, other = ("r", y, sy) if order == "rs" else ("t", z, sz)
        a = self._base(rel, self.batches).groupBy(F.col(mine).alias("k")).agg(F.count("*").alias("a"))
        b = self._base("s", self.batches).groupBy(F.col(other).alias("k")).agg(F.count("*").alias("b"))
        return a.join(b, "k").agg(F.sum(F.col("a") * F.col("b"))).first()[0] or 0

    def _intermediate(self) -> DataFrame:
        return self.spark.read.schema(self.middle).parquet(*self.kept)

    def batch(self, new: dict[str, DataFrame]) -> None:
        """new: the batch's rows of "r", "s" and "t"."""
        i = self.batches
        for rel, df in new.items():
            self.schemas.setdefault(rel, df.schema)
            self._write(df, f"{rel}{i}")
        delta = {rel: self.spark.read.schema(self.schemas[rel]).parquet(f"{self.path}/{rel}{i}") for rel in "rst"}
        first, last = ("r", "t") if self.order == "rs" else ("t", "r")
        self.batches += 1
        grown = self._pair(self.order, self._base(first, i + 1), delta["s"]).unionByName(self._pair(self.order, delta[first], self._base("s", i)))
        self.middle = grown.schema
        before = list(self.kept)
        self.kept.append(self._write(grown, f"{self.order}{i}"))
        other = "st" if self.order == "rs" else "rs"
        change = self._pair(other, self._base(last, i + 1), self.spark.read.schema(self.middle).parquet(self.kept[-1]))
        if before:
            change = change.unionByName(self._pair(other, delta[last], self.spark.read.schema(self.middle).parquet(*before)))
        self._write(change, f"result{i}")
        self.result = change.schema
        rebuilt, sizes = 0, {o: self._size(o) for o in ("rs", "st")}
        if self.adaptive and sizes[other] < sizes[self.order]:
            self.order = other
            whole = self._pair(other, self._base("r" if other == "rs" else "t", i + 1), self._base("s", i + 1))
            self.middle = whole.schema
            self.kept = [self._write(whole, f"{other}-whole{i}")]
            rebuilt = sum(self._base(rel, i + 1).count() for rel in ("s", "r" if other == "rs" else "t"))
        stored = sum(self._base(rel, i + 1).count() for rel in "rst")
        self.log.append((i, self.order, int(sizes[self.order]), rebuilt, stored))

    def results(self) -> DataFrame:
        y, sy, sz, z = self.keys
        parts = [self.spark.read.parquet(f"{self.path}/result{i}").select(y, sy, sz, z) for i in range(self.batches)]
        out = parts[0]
        for part in parts[1:]:
            out = out.unionByName(part)
        return out
