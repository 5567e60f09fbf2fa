"""Sessions in which a cube's placement is left as it is."""

from __future__ import annotations

from pyspark.sql import SparkSession


def cube_session(spark: SparkSession, p: int) -> SparkSession:
    """A child session whose joins accept partitioning by cell alone, with p shuffle partitions and no automatic broadcast.

    DataFrames are planned when an action runs, so these settings must belong to the session that reads the inputs; the
    caller's session stays as it is.
    """
    child = spark.newSession()
    for key, value in {
        "spark.sql.requireAllClusterKeysForCoPartition": "false",
        "spark.sql.shuffle.partitions": str(p),
        "spark.sql.autoBroadcastJoinThreshold": "-1",
        "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1",
    }.items():
        child.conf.set(key, value)
    return child
