"""Connected components of a link table by alternating star contractions, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm._common import discard, stored


def components(links: DataFrame) -> DataFrame:
    """links(a, b) -> (node, root): root is the smallest node reachable; nodes without links do not appear.

    Minima are aggregated before any join, so a node with very many links costs one partial row per task. Null ends and
    self links are ignored; an empty table gives an empty result. Ends after O(log^2 n) contractions at most.
    """
    edges = stored(_canonical(links.select("a", "b")))
    seen = _mark(edges)
    while seen[0]:
        new = stored(_small_star(_large_star(edges)))
        now = _mark(new)
        discard(edges)
        edges = new
        if now == seen:
            break
        seen = now
    roots = edges.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("root"))
    return roots.unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root"))).groupBy("node").agg(F.min("root").alias("root"))


def _canonical(links: DataFrame) -> DataFrame:
    """Each link once, its larger end first."""
    return links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def _large_star(edges: DataFrame) -> DataFrame:
    """Links every larger neighbour of a node to the smallest of its neighbours and itself."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return _canonical(both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")))


def _small_star(edges: DataFrame) -> DataFrame:
    """Links a node and its smaller neighbours to the smallest of them."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return _canonical(moved.unionByName(least.select("a", F.col("m").alias("b"))))
