"""The miner's first two growth steps on bit vectors instead of rows: windows of a pattern as bitmaps by bucket."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import windows


def bits_of(rows: DataFrame, *keys: str, wid: str = "wid") -> DataFrame:
    """(keys, bucket, bits): window numbers as one bitmap per bucket."""
    return rows.groupBy(*keys, F.bitmap_bucket_number(wid).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(wid)).alias("bits"))


def intersect(left: DataFrame, right: DataFrame, *keys: str) -> DataFrame:
    """Bitmaps that both sides have for the same keys and bucket, intersected."""
    both = left.select(*keys, "bucket", "bits").unionByName(right.select(*keys, "bucket", "bits"))
    return both.groupBy(*keys, "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("n")).filter("n = 2").drop("n")


def support(bits: DataFrame, *keys: str) -> DataFrame:
    return bits.groupBy(*keys).agg(F.sum(F.bitmap_count("bits")).alias("sup")).filter("sup > 0")


def pairs(seq: DataFrame, L: int, delta: int, I: int, match: str = "cumulative", edge: str = "all") -> DataFrame:
    """(s1, s2, g1, bucket, bits): pairs with the windows in which they start; gaps in units of I."""
    index = windows.postings(seq, L, edge)
    I = 1 if match == "exact" else I
    grid = bits_of(windows.grid(index, I, match, off_cap=delta).filter(F.col("g") * I <= delta), "sym", "g")
    first = bits_of(windows.starts(seq, L, edge), "sym")
    wanted = first.select(F.col("sym").alias("s1"), "bucket").join(grid.select(F.col("sym").alias("s2"), F.col("g").alias("g1"), "bucket"), "bucket").filter("s1 <> s2")
    left = wanted.join(first.withColumnRenamed("sym", "s1"), ["s1", "bucket"])
    right = wanted.join(grid.toDF("s2", "g1", "bucket", "bits"), ["s2", "g1", "bucket"])
    return intersect(left, right, "s1", "s2", "g1")


def triples(seq: DataFrame, L: int, delta: int, I: int, theta: int = 2, match: str = "cumulative", edge: str = "all") -> DataFrame:
    """(s1, s2, s3, g1, g2, sup): triples whose prefix and suffix pairs reach theta, by bitmaps all the way."""
    I = 1 if match == "exact" else I
    two = pairs(seq, L, delta, I, match, edge)
    known = support(two, "s1", "s2", "g1").filter(F.col("sup") >= theta).drop("sup")
    index = windows.postings(seq, L, edge)
    grid = bits_of(windows.grid(index, I, match), "sym", "g")
    suffix = known.toDF("s2", "s3", "g2")
    wanted = known.join(suffix, "s2").filter((F.col("s3") != F.col("s1")) & ((F.col("g1") + F.col("g2")) * I <= L))
    keys = ["s1", "s2", "s3", "g1", "g2"]
    left = wanted.join(two, ["s1", "s2", "g1"])
    right = wanted.withColumn("g", F.col("g1") + F.col("g2")).join(grid.withColumnRenamed("sym", "s3"), ["s3", "g"])
    return support(intersect(left, right, *keys), *keys).filter(F.col("sup") >= theta)
