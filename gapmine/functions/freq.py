"""Frequency measures of patterns, as columns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def event_support(seq: DataFrame) -> DataFrame:
    """(sym, sup): in how many bins each symbol occurs."""
    return seq.filter("sym is not null and t is not null").groupBy("sym").agg(F.countDistinct("t").alias("sup"))


def support(posts: DataFrame) -> DataFrame:
    """(pid, sup): how many windows each pattern starts."""
    return posts.groupBy("pid").agg(F.count("*").alias("sup"))


def expected_support(rates: Column, T: int) -> Column:
    """Support that independent events would give: T times the product of the events' shares of bins (rates: array of supports)."""
    share = F.aggregate(rates, F.lit(1.0), lambda a, s: a * (s.cast("double") / F.lit(float(max(T, 1)))))
    return F.lit(float(T)) * share


def leverage(sup: Column, exp: Column) -> Column:
    return sup.cast("double") - exp


def lift(sup: Column, exp: Column) -> Column:
    return F.try_divide(sup.cast("double"), exp)


def resolve(name: str | Callable[[Column, Column], Column]) -> Callable[[Column, Column], Column]:
    """'support', 'leverage', 'lift', or any function of (support, expected support)."""
    if callable(name):
        return name
    known = {"support": lambda sup, exp: sup.cast("double"), "leverage": leverage, "lift": lift}
    if name not in known:
        raise ValueError(f"measure: one of {sorted(known)} or a function")
    return known[name]
