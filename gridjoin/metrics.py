"""Measures of partitioning schemes, over routed counts (cell, rel, n) or results."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def cell_load(counts: DataFrame) -> DataFrame:
    return counts.groupBy("cell").agg(F.sum("n").alias("load"))


def load_summary(counts: DataFrame, h: int) -> DataFrame:
    """One row: routed rows, fullest cell, its load in units of h, cells used, skew degree (fullest over mean of used cells)."""
    per = cell_load(counts)
    out = per.agg(F.sum("load").cast("bigint").alias("routed"), F.max("load").cast("bigint").alias("max_load"), F.count("*").alias("cells_used"))
    return out.withColumn("load_in_h", F.round(F.col("max_load") / F.lit(float(max(h, 1))), 4)).withColumn("skew_degree", F.round(F.col("max_load") * F.col("cells_used") / F.col("routed"), 4))


def replication_factor(routed: int, upstream: int) -> float:
    """Rows a component receives over rows that the components right before it produced."""
    return routed / max(upstream, 1)


def network_factor(stages: list[tuple[int, int]], query_input: int, query_output: int) -> float:
    """Rows in and out of all component tasks over rows in and out of the query."""
    return sum(i + o for i, o in stages) / max(query_input + query_output, 1)


def temporal_skew(routed: DataFrame, p: int) -> DataFrame:
    """routed(batch, cell) -> one row per batch: active cells and p times the fullest cell over all rows of the batch."""
    per = routed.groupBy("batch", "cell").agg(F.count("*").alias("n"))
    return per.groupBy("batch").agg(F.count("*").alias("active_cells"), F.round(F.lit(p) * F.max("n") / F.sum("n"), 4).alias("skew"))


def producers_per_output(joined: DataFrame, ids: list[str], cell: str = "cell_code") -> DataFrame:
    """How many cells produced each result; 1 for every row if the scheme is right."""
    return joined.groupBy(*ids).agg(F.countDistinct(cell).alias("producers"))


def output_load(joined: DataFrame, cell: str = "cell_code") -> DataFrame:
    return joined.groupBy(cell).agg(F.count("*").alias("n"))


def count_exchanges(df: DataFrame) -> int:
    """Shuffles of the plan as it would run."""
    return len(re.findall(r"^[\s:+\-|*()0-9]*Exchange ", df._jdf.queryExecution().executedPlan().toString(), re.M))


def progress_metrics(query) -> dict:
    """Throughput, latency and state of a streaming query's last batch."""
    p = query.lastProgress or {}
    state = p.get("stateOperators", [])
    return {
        "rows_per_second": p.get("processedRowsPerSecond"),
        "batch_ms": p.get("durationMs", {}).get("triggerExecution"),
        "state_rows": sum(s.get("numRowsTotal", 0) for s in state),
        "state_bytes": sum(s.get("memoryUsedBytes", 0) for s in state),
        "late_rows": sum(s.get("numRowsDroppedByWatermark", 0) for s in state),
    }
