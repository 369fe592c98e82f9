"""Connected components of an edge table, by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _print_of(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v") % 1_000_003), F.sum(F.xxhash64("v", "u") % 999_983)).first())


def components(edges: DataFrame) -> DataFrame:
    """edges (u, v), u and v long -> (node, component): component is the smallest node reached. Nodes without edges don't appear.

    Each step replaces the edges by a star of smaller diameter, so few rounds are needed; only counts and check sums reach the driver."""
    current = written(edges.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    before = _print_of(current)
    while before[0]:
        both = current.unionByName(current.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        large = written(large, "large")
        small_least = large.groupBy("u").agg(F.min("v").alias("m"))
        joined = large.join(small_least, "u")
        small = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(joined.select("u", F.col("m").alias("v")))
        current = written(small.filter("u <> v").distinct(), "small")
        now = _print_of(current)
        if now == before:
            break
        before = now
    reached = current.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("component"))
    return reached.unionByName(current.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
