"""Random patterns, brute force, and the best of several trials."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ...sources.simulate import _draw
from .. import windows


def random_patterns(spark: SparkSession, symbols: int, l: int, k: int, delta: int = 0, seed: int = 1) -> DataFrame:
    """(pid, ev, gap): k patterns of l distinct uniformly drawn symbols: the first l of the symbols in an order drawn for each pattern."""
    rows = spark.range(k).withColumnRenamed("id", "pid")
    keyed = F.transform(F.sequence(F.lit(0), F.lit(symbols - 1)), lambda s: F.struct(_draw(F.lit(seed), F.col("pid"), s).alias("u"), s.alias("s")))
    gaps = F.transform(F.sequence(F.lit(1), F.lit(l - 1)), lambda j: (_draw(F.lit(seed), F.col("pid"), j, F.lit(7)) % (delta + 1)).cast("long"))
    return rows.select("pid", F.transform(F.slice(F.array_sort(keyed), 1, l), lambda x: x["s"]).alias("ev"), gaps.alias("gap"))


def enumerate_patterns(seq: DataFrame, l: int, L: int, delta: int, I: int, match: str = "cumulative", edge: str = "all") -> DataFrame:
    """(ev, gap, sup): every pattern of size l by enumerating the combinations of events in each window. For small data: the truth of tests."""
    I = 1 if match == "exact" else I
    index = windows.postings(seq, L, edge).select("wid", "sym", "off")
    near = index.withColumn("g", F.col("off") if match == "exact" else F.explode(F.array(F.floor(F.col("off") / I), F.floor(F.col("off") / I) + 1)) if match == "cumulative" else F.floor(F.col("off") / I))
    close = near.filter(F.col("off") <= delta).select("wid", "sym", "g").distinct()
    near = near.select("wid", "sym", "g").distinct() if l > 2 else close
    rows = windows.starts(seq, L, edge).select("wid", F.array("sym").alias("ev"), F.array(F.lit(0).cast("long")).alias("at"))
    for j in range(1, l):
        # an event's grid values are told apart before the join, so that a combination can't come twice
        step = rows.join(close if j == 1 else near, "wid").filter(~F.array_contains("ev", F.col("sym")))
        d = (F.col("g") - F.element_at("at", -1)) * I
        step = step.filter((d >= 0) & (d <= delta) & (F.col("g") * I <= L))
        rows = step.select("wid", F.concat("ev", F.array("sym")).alias("ev"), F.concat("at", F.array("g")).alias("at"))
    gap = F.transform(F.zip_with(F.slice("at", 2, l - 1), F.slice("at", 1, l - 1), lambda b, a: b - a), lambda x: x * I)
    return rows.select("ev", gap.alias("gap")).groupBy("ev", "gap").agg(F.count("*").alias("sup"))


def best_of(trials: DataFrame, keys: list[str], metric: str) -> DataFrame:
    """The trial with the best metric per key; all columns of trials."""
    names = [c for c in trials.columns if c not in keys]
    return trials.groupBy(*keys).agg(F.max_by(F.struct(*names), F.struct(metric, F.to_json(F.struct(*names)))).alias("b")).select(*keys, "b.*")
