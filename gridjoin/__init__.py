"""Joins of many relations on Spark that stay balanced under skew: partitioning schemes, local joins, measures, adaptivity."""
