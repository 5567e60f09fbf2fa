"""All registered queries of the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridjoin import registry
from gridjoin.operators import aggregates, joins, relational, scans  # noqa: F401
from gridjoin.streaming import queries as streams  # noqa: F401
from gridjoin.workloads import cluster, schemes, skew, sweeps  # noqa: F401


def queries() -> dict:
    return dict(registry.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(registry.SQL)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cluster.failing_machines(spark, sf_dir, threshold=1)
