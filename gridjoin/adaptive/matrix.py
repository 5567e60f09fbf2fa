"""Online two-way equality joins whose placement changes while they run: kept state, minimal and non-blocking migration.

Cells ("machines") keep the rows of both sides as keyed state. A layout says which machines a row belongs to: hash partitioning by
key, or a matrix in which rows of one side own a line and are copied along it. When the layout changes, every machine first
adopts what it already holds; only rows that a machine needs and does not hold are sent, in several steps. Meanwhile new rows meet
the old rows where the old layout put them, and each other where the new layout puts them, so no result waits and none comes twice.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from gridjoin.adaptive.controller import SchemeController
from gridjoin.adaptive.one_bucket import Controller, line
from gridjoin.functions import MULTIPLIERS, PRIME, SPREAD, coordinate
from gridjoin.operators.scans import scratch

ADOPT, PUT, PROBE, FRESH, JOIN, DROP = range(6)  # in the order in which a machine takes them in a step, drops first
STEP = "machine int, shard int, action int, epoch int, side string, id long, key long"
SHARDS = 16  # of a machine's keys: a task holds the rows of one at a time
ROW, PIECE = np.dtype([("id", "<i8"), ("key", "<i8"), ("fresh", "?")]), 1 << 16


@dataclass(frozen=True)
class Layout:
    """machines: for a matrix of a x b, the machine of each cell, row by row; hash partitioning over p machines without."""

    p: int
    a: int = 0
    b: int = 0
    machines: tuple[int, ...] = ()

    @staticmethod
    def hashed(p: int) -> Layout:
        return Layout(p)

    @staticmethod
    def matrix(a: int, b: int) -> Layout:
        return Layout(a * b, a, b, tuple(range(a * b)))

    def reshaped(self, a: int, b: int) -> Layout:
        """The matrix a x b, both powers of two apart from this one, with machines named so that each keeps what it can: halving
        the lines of one side merges neighbours, and the machines of a merged pair share the columns that are cut in two."""
        if not self.machines:
            return Layout.matrix(a, b)
        now = self
        while now.a > a:
            now = Layout(now.p, now.a // 2, now.b * 2, tuple(now.machines[(2 * i + j % 2) * now.b + j // 2] for i in range(now.a // 2) for j in range(now.b * 2)))
        while now.a < a:
            now = Layout(now.p, now.a * 2, now.b // 2, tuple(now.machines[i // 2 * now.b + 2 * j + i % 2] for i in range(now.a * 2) for j in range(now.b // 2)))
        return now

    def lines(self, side: str) -> list[list[int]]:
        """Machines of each line that a row of this side can own."""
        cells = [list(self.machines[i * self.b : (i + 1) * self.b]) for i in range(self.a)]
        return cells if side == "r" else [list(column) for column in zip(*cells)]

    def of(self, side: str) -> Column:
        """Machines of a row (id, key)."""
        if not self.machines:
            return F.array(coordinate(F.col("key"), self.p))
        own = F.array(*(F.array(*(F.lit(m) for m in ms)) for ms in self.lines(side)))
        return F.element_at(own, line(F.col("id"), len(self.lines(side))) + 1)

    def holds(self, machine: int, side: str, id_: int, key: int) -> bool:
        """Whether the row belongs to the machine."""
        return bool(self.holding(machine, side, np.array([id_]), np.array([key]))[0])

    def holding(self, machine: int, side: str, ids: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """Which rows belong to the machine: the same arithmetic as of()."""
        mixed = lambda v: (v % PRIME * MULTIPLIERS[0] + 11) % PRIME
        if not self.machines:
            return mixed(keys) // SPREAD % self.p == machine
        lines = self.lines(side)
        own = np.array([machine in line for line in lines])
        return own[(mixed(ids) * len(lines) / float(PRIME)).astype(np.int64)]


def _pairs(left: np.ndarray, right: np.ndarray, size: int = 1 << 18) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids of rows with equal keys, about `size` pairs at a time."""
    right = right[np.argsort(right["key"], kind="stable")]
    keys = np.ascontiguousarray(right["key"])
    low, high = np.searchsorted(keys, left["key"], "left"), np.searchsorted(keys, left["key"], "right")
    met = high > low
    ids, low, n = left["id"][met], low[met], (high - low)[met]
    ends, start = np.cumsum(n), 0
    while start < len(n):
        stop = max(start + 1, int(np.searchsorted(ends, size + (ends[start - 1] if start else 0), "right")))
        m = n[start:stop]
        at = np.arange(m.sum()) + np.repeat(low[start:stop] - (np.cumsum(m) - m), m)
        yield np.repeat(ids[start:stop], m), right["id"][at]
        start = stop


def shard() -> Column:
    """A row's shard: by its key, and apart from the hash that names machines."""
    return coordinate(F.col("key"), SHARDS, 3).alias("shard")


class _Kept:
    """Rows of one layout that a machine holds, by side. State keeps them in pieces: a step reads them once and adds its own."""

    def __init__(self, state):
        self.state, self.pieces, self.n = state, {"r": [], "s": []}, 0
        for (name,), (data,) in state.iterator():
            self.pieces[name[0]].append(np.frombuffer(data, ROW))
            self.n += 1

    def rows(self, side: str, fresh: bool = False) -> np.ndarray:
        """All rows of a side, or those that came after the layout changed."""
        own = np.concatenate([np.empty(0, ROW), *self.pieces[side]])
        return own[own["fresh"]] if fresh else own

    def add(self, side: str, rows: np.ndarray) -> None:
        for i in range(0, len(rows), PIECE):
            self.pieces[side].append(rows[i : i + PIECE])
            self.state.updateValue((f"{side}{self.n}",), (rows[i : i + PIECE].tobytes(),))
            self.n += 1


class _Machine(StatefulProcessor):
    """Rows of two layouts at a time, by side. A machine's keys are dealt to shards, which join their rows as arrays."""

    def __init__(self, layouts: list[Layout]):
        self.layouts = layouts

    def init(self, handle) -> None:
        self.slots = [handle.getMapState(name, "k string", "v binary") for name in ("even", "odd")]

    def handleInputRows(self, key, rows, timerValues):
        machine, step, kept = int(key[0]), pd.concat(list(rows)), {}
        for (action, epoch), part in sorted(step.groupby(["action", "epoch"]), key=lambda x: (x[0][0] != DROP, x[0][0])):
            if action == DROP:
                self.slots[epoch % 2].clear()
                continue
            for e in (epoch - 1, epoch) if action == ADOPT else (epoch,):
                if e % 2 not in kept:
                    kept[e % 2] = _Kept(self.slots[e % 2])
            here = kept[epoch % 2]
            if action == ADOPT:
                self._adopt(machine, epoch, kept[(epoch - 1) % 2], here)
                continue
            new = {side: self._array(part[part.side == side], action == FRESH) for side in "rs"}
            if action in (PROBE, FRESH, JOIN):
                old = {side: here.rows(side, action == FRESH) for side in "rs"}
                met = old["s"] if action == PROBE else np.concatenate([old["s"], new["s"]])  # probing rows meet each other in the next layout
                for r, s in chain(_pairs(new["r"], met), _pairs(old["r"], new["s"])):
                    yield pd.DataFrame({"r_id": r, "s_id": s})
            if action != PROBE:
                for side in "rs":
                    here.add(side, new[side])

    def _array(self, part: pd.DataFrame, fresh: bool) -> np.ndarray:
        out = np.empty(len(part), ROW)
        out["id"], out["key"], out["fresh"] = part.id, part.key, fresh
        return out

    def _adopt(self, machine: int, epoch: int, old: _Kept, new: _Kept) -> None:
        """Rows that the machine holds and still needs enter the new layout without being sent."""
        for side in "rs":
            rows = old.rows(side)
            rows = rows[self.layouts[epoch].holding(machine, side, rows["id"], rows["key"])]
            rows["fresh"] = False
            new.add(side, rows)

    def close(self) -> None:
        pass


@dataclass
class OnlineTwoWay:
    """The join of r and s on key, both sides arriving in batches of (id, key); rows without key are left.

    change(batch number, sizes so far, routed batch) names the next layout or None. chunks: steps over which a migration is spread.
    """

    spark: SparkSession
    layout: Layout
    change: object = None
    chunks: int = 2
    log: list[dict] = field(default_factory=list)

    def __post_init__(self):
        self.session = self.spark.newSession()
        self.session.conf.set("spark.sql.shuffle.partitions", str(self.layout.p))  # a state partition for each machine
        self.session.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        self.source, self.result, self.checkpoint, self.rows = (scratch(self.spark, name) for name in ("steps", "results", "checkpoint", "rows"))
        self.layouts, self.epoch, self.moving, self.old, self.batches, self.done = [self.layout], 0, None, None, 0, []
        self.sizes = {"r": 0, "s": 0}

    def _stored(self, batches: range, sides: list[str]) -> DataFrame:
        return self.session.read.schema("side string, id long, key long").parquet(*(f"{self.rows}/batch={i}/side={s}" for i in batches for s in sides))

    def _routed(self, rows: DataFrame, layout: Layout, action: int, epoch: int) -> DataFrame:
        by_side = F.when(F.col("side") == "r", layout.of("r")).otherwise(layout.of("s"))
        return rows.select(F.explode(by_side).alias("machine"), shard(), F.lit(action).alias("action"), F.lit(epoch).alias("epoch"), "side", "id", "key")

    def _order(self, action: int, epoch: int) -> DataFrame:
        """A word to every shard of every machine."""
        return self.session.range(self.layout.p * SHARDS).select(F.expr(f"int(id div {SHARDS})").alias("machine"), F.expr(f"int(id % {SHARDS})").alias("shard"), F.lit(action).alias("action"), F.lit(epoch).alias("epoch"), F.lit("").alias("side"), F.lit(0).cast("long").alias("id"), F.lit(0).cast("long").alias("key"))

    def batch(self, r: DataFrame, s: DataFrame) -> None:
        """Takes a batch: r and s with columns id and key."""
        here = f"{self.rows}/batch={self.batches}"
        for side, df in (("r", r), ("s", s)):
            df.where("id is not null and key is not null").select(F.lit(side).alias("side"), F.col("id").cast("long").alias("id"), F.col("key").cast("long").alias("key")).write.parquet(f"{here}/side={side}")
        new = self._stored(range(self.batches, self.batches + 1), ["r", "s"])
        counts = {x.side: x.n for x in new.groupBy("side").agg(F.count("*").alias("n")).collect()}
        self.sizes = {k: n + counts.get(k, 0) for k, n in self.sizes.items()}
        step = [self._order(DROP, self.old)] if self.old is not None else []  # state of a layout that has been left
        self.old = None
        if self.moving is None and self.batches and self.change and (target := self.change(self.batches, dict(self.sizes), self.last)):
            step.append(self._order(ADOPT, self.epoch + 1))
            self.layouts.append(target)
            self.moving, self.before = 0, self.batches
        now = self.layouts[self.epoch]
        if self.moving is None:
            step.append(self._routed(new, now, JOIN, self.epoch))
        else:
            step += [self._sent(), self._routed(new, now, PROBE, self.epoch), self._routed(new, self.layouts[-1], FRESH, self.epoch + 1)]
        self.last = self._routed(new, now, JOIN, self.epoch)
        self._run(step)
        if self.moving is not None:
            self.moving += 1
            if self.moving == self.chunks:
                self.epoch, self.moving, self.old = self.epoch + 1, None, self.epoch
        self.batches += 1

    def _sent(self) -> DataFrame:
        """This step's part of the rows that machines need and do not hold; a side none of whose rows move is not read."""
        old, new = self.layouts[-2], self.layouts[-1]
        sides = [x for x in "rs" if not (old.machines and new.machines) or not all(set(m) <= set(old.lines(x)[i * len(old.lines(x)) // len(new.lines(x))]) for i, m in enumerate(new.lines(x)))]
        rows = self._stored(range(self.before), sides).where(F.pmod(F.xxhash64("id"), F.lit(self.chunks)) == self.moving)
        needs = F.when(F.col("side") == "r", F.array_except(new.of("r"), old.of("r"))).otherwise(F.array_except(new.of("s"), old.of("s")))
        sent = rows.select(F.explode(needs).alias("machine"), shard(), F.lit(PUT).alias("action"), F.lit(self.epoch + 1).alias("epoch"), "side", "id", "key")
        moved = {x.side: x.n for x in sent.groupBy("side").agg(F.count("*").alias("n")).collect()}
        self.log.append({"epoch": self.epoch + 1, "step": self.moving, "batch": self.batches, "a": new.a, "b": new.b, "moved_r": moved.get("r", 0), "moved_s": moved.get("s", 0), "received": sum(self.sizes.values())})
        return sent

    def _run(self, step: list[DataFrame]) -> None:
        """One micro-batch of the stream; a batch that runs again overwrites its own results."""
        rows = step[0]
        for part in step[1:]:
            rows = rows.unionByName(part)
        rows.write.mode("append").parquet(self.source)
        arriving = self.session.readStream.schema(STEP).parquet(self.source)
        out = arriving.groupBy("machine", "shard").transformWithStateInPandas(_Machine(self.layouts), "r_id long, s_id long", "append", "None")

        def sink(batch: DataFrame, batch_id: int) -> None:
            batch.write.mode("overwrite").parquet(f"{self.result}/batch={batch_id}")
            self.done.append(batch_id)

        out.writeStream.foreachBatch(sink).option("checkpointLocation", self.checkpoint).trigger(availableNow=True).start().awaitTermination()

    def results(self) -> DataFrame:
        """r_id, s_id of all batches so far."""
        return self.spark.read.schema("r_id long, s_id long").parquet(*(f"{self.result}/batch={i}" for i in sorted(set(self.done))))


def following_sizes(p: int):
    """Changes of a one-bucket matrix that follows the sizes of both sides: decided anew once as many rows have come as before."""
    control = Controller(p)
    seen = {"r": 0, "s": 0}
    current = [Layout.matrix(control.a, control.b)]

    def change(_, sizes, __):
        grown = control.batch(sizes["r"] - seen["r"], sizes["s"] - seen["s"])
        seen.update(sizes)
        if grown:
            current[0] = current[0].reshaped(control.a, control.b)
            return current[0]

    return current[0], change, control


def leaving_hash(p: int, a: int, b: int, control: SchemeController | None = None):
    """Hash partitioning until a batch loads its cells unevenly; then the matrix a x b."""
    control = control or SchemeController()
    left = [False]

    def change(_, __, last: DataFrame):
        if left[0]:
            return None
        loads = {x.machine: x.n for x in last.groupBy("machine").agg(F.count("*").alias("n")).collect()}  # one row for each machine
        if control.decide([loads.get(m, 0) for m in range(p)]) == "random":
            left[0] = True
            return Layout.matrix(a, b)

    return Layout.hashed(p), change, control
