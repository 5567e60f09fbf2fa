"""Micro-batch runs of streaming queries over files, with results read back as tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.operators.scans import scratch


def event_files(spark: SparkSession, events: DataFrame, parts: int = 4, key: str = "ts") -> str:
    """Events cut by time into `parts` files that arrive one after the other, equal slices of the time span each. A file is
    a micro-batch of a replay, so it is written by one task; a real source has files of its own."""
    path, micros = scratch(spark, "stream"), F.unix_micros(F.col(key).cast("timestamp"))
    lo, hi = events.agg(F.min(micros), F.max(micros)).first()
    slot = F.floor((micros - lo) * parts / F.lit((hi or 0) - (lo or 0) + 1)).cast("int")
    for i in range(parts):
        events.where(slot == i).coalesce(1).write.mode("append").parquet(path)
    return path


def replay(stream: DataFrame, mode: str, sink: Callable[[DataFrame, int], None]) -> None:
    """Runs a streaming query over all files that are there, handing each micro-batch to sink(batch, batch_id)."""
    spark = stream.sparkSession
    run = stream.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", scratch(spark, "checkpoint")).trigger(availableNow=True).start()
    run.awaitTermination()


def collected(stream: DataFrame, mode: str = "append") -> DataFrame:
    """The stream's result as a table. append: all batches; complete: the last one. A batch that runs again overwrites its own
    folder, so results are exact after failures."""
    spark, path = stream.sparkSession, scratch(stream.sparkSession, "result")
    last: list[int] = []

    def sink(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        last.append(batch_id)

    replay(stream, mode, sink)
    if not last:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{path}/batch={last[-1]}")
    return spark.read.schema(stream.schema).parquet(*(f"{path}/batch={i}" for i in last))
