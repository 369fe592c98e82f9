"""Joins by range, interval and time that Spark would otherwise run as nested loops."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, left_t: str, right_t: str, before: int, after: int) -> DataFrame:
    """Pairs with left_t - before <= right_t <= left_t + after: an equi-join on segments of the range's width, right rows copied to neighbours."""
    width = max(1, before + after)
    l = left.withColumn("_seg", F.floor(F.col(left_t) / width))
    at = F.floor(F.col(right_t) / width)
    r = right.withColumn("_seg", F.explode(F.array(at - 1, at, at + 1)))
    return l.join(r, "_seg").filter((F.col(right_t) >= F.col(left_t) - before) & (F.col(right_t) <= F.col(left_t) + after)).drop("_seg")


def interval_join(left: DataFrame, right: DataFrame, ls: str, le: str, rs: str, re: str, width: int) -> DataFrame:
    """Pairs of overlapping closed intervals; each interval is copied to the segments it touches, and a pair counts in the segment where the later one starts."""
    cut = lambda c: F.floor(F.col(c) / width)
    l = left.withColumn("_seg", F.explode(F.sequence(cut(ls), cut(le))))
    r = right.withColumn("_seg", F.explode(F.sequence(cut(rs), cut(re))))
    meets = (F.col(ls) <= F.col(re)) & (F.col(rs) <= F.col(le)) & (F.col("_seg") == F.floor(F.greatest(F.col(ls), F.col(rs)) / width))
    return l.join(r, "_seg").filter(meets).drop("_seg")


def asof_join(left: DataFrame, right: DataFrame, key: str, t: str, value: str, order: str) -> DataFrame:
    """left with the latest earlier `value` of the same key (as last_value): one sort of the union, no pairs.

    order: a column that both have and that breaks ties of t."""
    a = left.withColumn("_side", F.lit(1)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(key, t, order, F.col(value).alias("_v")).withColumn("_side", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(t, order).rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("last_value", F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_side", "_v")
