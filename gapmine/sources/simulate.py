"""Planted pattern workloads: background from the `events` table, planted instances from portable integer arithmetic.

The same arithmetic is available as SQL for DuckDB, so that both sides build identical inputs."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_MOD = 2**31


@dataclass(frozen=True)
class Setting:
    """One workload: sigma is the standard deviation of each gap in ms, keep the probability that an event takes part."""

    name: str
    sigma: float = 0.0
    keep: float = 1.0
    rate: float = 0.2
    symbols: int = 50
    patterns: int = 5
    size: int = 5
    most_gap: int = 100
    tolerance: int = 2
    seed: int = 1

    def with_(self, **changes) -> Setting:
        return replace(self, **changes)


#: The five kinds of workload and their parameters.
SETTINGS = {
    "s1": Setting("s1", tolerance=1),
    "s2_10": Setting("s2_10", sigma=10.0),
    "s2_20": Setting("s2_20", sigma=20.0),
    "s3": Setting("s3", symbols=200, tolerance=1),
    "s3_1000": Setting("s3_1000", symbols=1000, tolerance=1),
    "s4": Setting("s4", sigma=10.0, keep=0.8, rate=0.4),
    "s5": Setting("s5", sigma=30.0, keep=2 / 3, rate=0.2),
}
#: Steps between the symbols of a pattern; each has no factor in common with 50, so five symbols are distinct.
STEPS = (1, 3, 7, 9, 11, 13, 17, 19)


def draw_sql(*parts: str, dialect: str = "spark") -> str:
    """SQL for an integer in [0, 2^31) made from integer expressions."""
    x = " + ".join(f"({p}) * {c}" for p, c in zip(parts, (7919, 104729, 1299709, 15485863, 32452843)))
    x = f"(({x}) % {_MOD})"
    for _ in range(3):
        y = f"(({x} * 1103515245 + 12345) % {_MOD})"
        x = f"xor({y}, {y} >> 13)" if dialect == "duckdb" else f"({y} ^ shiftright({y}, 13))"
    return x


def _draw(*parts):
    x = None
    for p, c in zip(parts, (7919, 104729, 1299709, 15485863, 32452843)):
        term = (p if not isinstance(p, (int, float)) else F.lit(int(p))).cast("long") * F.lit(c).cast("long")
        x = term if x is None else x + term
    x = x % F.lit(_MOD)
    for _ in range(3):
        y = (x * F.lit(1103515245).cast("long") + 12345) % F.lit(_MOD)
        x = y.bitwiseXOR(F.shiftright(y, 13))
    return x


def seconds_of(events_rows: int, setting: Setting) -> float:
    """Time span at which the background rows mean 2 events a second and symbol."""
    return events_rows / (2.0 * setting.symbols)


def truth(spark: SparkSession, s: Setting) -> DataFrame:
    """(pattern, ev, gap): the planted patterns, gaps in ms."""
    p, j = F.col("pattern"), lambda n: F.sequence(F.lit(0), F.lit(n - 1))
    base, step = _draw(F.lit(s.seed), p, F.lit(1)) % s.symbols, F.element_at(F.array(*[F.lit(x) for x in STEPS]), (_draw(F.lit(s.seed), p, F.lit(2)) % len(STEPS) + 1).cast("int"))
    rows = spark.range(s.patterns, numPartitions=1).withColumnRenamed("id", "pattern")
    return rows.select("pattern", F.transform(j(s.size), lambda i: ((base + step * i) % s.symbols).cast("int")).alias("ev"), F.transform(j(s.size - 1), lambda i: (_draw(F.lit(s.seed), p, i + 10) % s.most_gap).cast("long")).alias("gap"))


def planted(spark: SparkSession, s: Setting, t_ms: int) -> DataFrame:
    """(sym, t_ms, planted, inst): the planted events over t_ms milliseconds."""
    n = max(1, int(s.rate * t_ms / 1000))
    inst = spark.range(n * s.patterns).select((F.col("id") % s.patterns).alias("pattern"), F.floor(F.col("id") / s.patterns).cast("long").alias("inst"))
    start = (_draw(F.lit(s.seed), F.col("pattern"), F.col("inst"), F.lit(3)) * F.lit(int(t_ms)) / F.lit(_MOD)).cast("double")
    rows = inst.join(F.broadcast(truth(spark, s)), "pattern").withColumn("start", F.floor(start))
    rows = rows.select("pattern", "inst", "start", "gap", F.posexplode("ev").alias("j", "sym"))
    rows = rows.withColumn("base", F.col("start") + F.aggregate(F.slice("gap", 1, F.col("j")), F.lit(0).cast("long"), lambda a, g: a + g))
    if s.sigma:
        def noise(g):
            total = None
            for c in range(12):
                u = _draw(F.lit(s.seed), F.col("pattern"), F.col("inst"), g + 100, F.lit(c)) / F.lit(float(_MOD))
                total = u if total is None else total + u
            return (total - 6.0) * s.sigma

        shift = F.aggregate(F.when(F.col("j") > 0, F.sequence(F.lit(1), F.col("j"))).otherwise(F.array().cast("array<int>")), F.lit(0.0), lambda a, g: a + noise(g))
        rows = rows.withColumn("base", F.floor(F.col("base") + shift + 0.5))
    if s.keep < 1:
        rows = rows.filter(_draw(F.lit(s.seed), F.col("pattern"), F.col("inst"), F.col("j") + 50) < int(s.keep * _MOD))
    return rows.filter((F.col("base") >= 0) & (F.col("base") < t_ms)).select("sym", F.col("base").cast("long").alias("t_ms"), F.col("pattern").alias("planted"), "inst")


def background(events: DataFrame, s: Setting, t_ms: int) -> DataFrame:
    """(sym, t_ms, planted, inst): the events table, its times mapped onto [0, t_ms)."""
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    k = F.get_json_object("props", "$.k").cast("long")
    number = k if s.symbols <= 100 else k + 100 * (F.col("user_id") % 10)
    ends = events.agg(F.min(us).alias("lo"), F.max(us).alias("hi"))
    rows = events.select((number % s.symbols).cast("int").alias("sym"), us.alias("us")).crossJoin(F.broadcast(ends))
    at = F.floor((F.col("us") - F.col("lo")) * F.lit(float(t_ms)) / (F.col("hi") - F.col("lo") + 1))
    return rows.select("sym", at.cast("long").alias("t_ms"), F.lit(None).cast("long").alias("planted"), F.lit(None).cast("long").alias("inst"))


def workload(spark: SparkSession, events: DataFrame, s: Setting, half: bool = False) -> tuple[DataFrame, int]:
    """(events with the planted ones, span in ms). half: the first half of the background only."""
    if half:
        cut = events.agg(F.percentile(F.unix_micros(F.col("ts").cast("timestamp")), 0.5)).first()[0]
        events = events.filter(F.unix_micros(F.col("ts").cast("timestamp")) < cut)
    t_ms = int(seconds_of(events.count(), s) * 1000)
    return background(events, s, t_ms).unionByName(planted(spark, s, t_ms)), t_ms


def binned(rows: DataFrame, bin_ms: int) -> DataFrame:
    """(sym, t) in bins of bin_ms milliseconds."""
    return rows.select("sym", F.floor(F.col("t_ms") / bin_ms).cast("long").alias("t")).distinct()


def limits(s: Setting, bin_ms: int) -> tuple[int, int]:
    """(delta, L) in bins: the largest planted gap, and that times the number of gaps."""
    return -(-s.most_gap // bin_ms), -(-s.most_gap * (s.size - 1) // bin_ms)
