"""Single patterns: occurrences, matching, relaxations, compositions, closed and maximal ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def occurrences(seq: DataFrame, ev: list[int], gap: list[int]) -> DataFrame:
    """(t1, .., tl): exact occurrences of one pattern, a chain of equi-joins on shifted times."""
    rows = seq.filter(F.col("sym") == ev[0]).select(F.col("t").alias("t1"))
    total = 0
    for j, (e, g) in enumerate(zip(ev[1:], gap), start=2):
        total += g
        step = seq.filter(F.col("sym") == e).select((F.col("t") - total).alias("t1"), F.col("t").alias(f"t{j}"))
        rows = rows.join(step, "t1")
    return rows.select(*(f"t{j}" for j in range(1, len(ev) + 1)))


def matches(gap: Column, times: Column, I: int, mode: str = "cumulative") -> Column:
    """Whether occurrence times (array) match relaxed gaps (array): each offset within [sum of gaps - I, sum + I), or each step for mode='per_gap'."""
    if mode == "exact":
        pairs = F.zip_with(gap, F.zip_with(F.slice(times, 2, F.size(times) - 1), F.slice(times, 1, F.size(times) - 1), lambda b, a: b - a), lambda g, d: g == d)
    elif mode == "per_gap":
        steps = F.zip_with(F.slice(times, 2, F.size(times) - 1), F.slice(times, 1, F.size(times) - 1), lambda b, a: b - a)
        pairs = F.zip_with(gap, steps, lambda g, d: (d >= g - I) & (d < g + I))
    else:
        offsets = F.transform(F.slice(times, 2, F.size(times) - 1), lambda t: t - F.element_at(times, 1))
        sums = F.transform(F.sequence(F.lit(1), F.size(gap)), lambda j: F.aggregate(F.slice(gap, 1, j), F.lit(0).cast("long"), lambda a, g: a + g))
        pairs = F.zip_with(sums, offsets, lambda s, o: (o >= s - I) & (o < s + I))
    return F.forall(pairs, lambda x: x)


def relaxations(times: DataFrame, I: int, mode: str = "cumulative", col: str = "times") -> DataFrame:
    """times with gap (array): all relaxed gap lists that an instance's times match, gaps below 0 left out."""
    size = times.select(F.max(F.size(col))).first()[0] or 0
    rows = times.withColumn("gap", F.array().cast("array<bigint>"))
    for j in range(1, size):
        base = F.element_at(col, 1) if mode == "cumulative" else F.element_at(col, j)
        low = F.floor((F.element_at(col, j + 1) - base) / I).cast("long") * I
        before = F.aggregate("gap", F.lit(0).cast("long"), lambda a, g: a + g) if mode == "cumulative" else F.lit(0).cast("long")
        rows = rows.withColumn("rel", F.explode(F.array(low, low + I))).withColumn("gap", F.concat("gap", F.array(F.col("rel") - before))).filter(F.element_at("gap", -1) >= 0).drop("rel")
    return rows


def gap_grid(I: int, delta: int) -> list[int]:
    return [i * I for i in range(delta // I + 1)]


def within(gap: Column, delta: int, L: int) -> Column:
    return F.forall(gap, lambda g: g <= delta) & (F.aggregate(gap, F.lit(0).cast("long"), lambda a, g: a + g) <= L)


def distinct_events(ev: Column) -> Column:
    return F.size(F.array_distinct(ev)) == F.size(ev)


def is_sub_pattern(small_ev: Column, small_gap: Column, big_ev: Column, big_gap: Column) -> Column:
    """Whether a shorter pattern is a run of consecutive events of a longer one, gaps included."""
    n = F.size(small_ev)
    starts = F.sequence(F.lit(1), F.size(big_ev) - n + 1)
    return (F.size(big_ev) > n) & F.exists(starts, lambda s: (F.slice(big_ev, s, n) == small_ev) & (F.slice(big_gap, s, n - 1) == small_gap))


def _outgrown(patterns: DataFrame, same_support: bool) -> DataFrame:
    a, b = patterns.alias("a"), patterns.alias("b")
    inside = (F.element_at("a.ev", 1) == F.col("e")) & is_sub_pattern(F.col("a.ev"), F.col("a.gap"), F.col("b.ev"), F.col("b.gap"))
    if same_support:
        inside = inside & (F.col("a.sup") == F.col("b.sup"))
    longer = b.withColumn("e", F.explode("b.ev"))
    return a.join(longer, inside, "left_anti")


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns (ev, gap, sup) without a longer one of equal support that holds them; the join is on a shared event."""
    return _outgrown(patterns, True)


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without any longer one that holds them."""
    return _outgrown(patterns, False)
