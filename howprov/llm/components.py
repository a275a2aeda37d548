"""Connected components of an undirected graph by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, discard


def _minima(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))


def _both(edges: DataFrame) -> DataFrame:
    return edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))


def components(edges: DataFrame) -> DataFrame:
    """edges: a, b (long, not null). Returns vertex, component (the smallest vertex reachable) for all vertices but the smallest ones.

    Every step is two shuffles over the edges that are left, whose lineage is cut; the number of steps grows with the
    logarithm of the longest path. A vertex with very many edges is combined before the shuffle and split as a skewed join.
    """
    now = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    before = None
    while True:
        mark = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v") % 1_000_003).alias("s")).first()
        if mark == before:
            out = now.select(F.col("u").alias("vertex"), F.col("v").alias("component"))
            out._written_at = now._written_at
            return out
        before, last = mark, now
        both = _both(now)
        large = cut(both.join(_minima(both), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "large-star")
        small = large.join(_minima(large), "u")  # here u > v for every edge
        now = cut(small.select("v", "m").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(_minima(large).select("u", F.col("m").alias("v"))).distinct(), "small-star")
        discard(last, large)
