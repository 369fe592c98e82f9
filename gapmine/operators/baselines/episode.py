"""Episodes: exact gap patterns grown with a fixed minimum support, and their rules."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...plans import budget
from .. import mine


def episodes(seq: DataFrame, l: int, delta: int, L: int, min_support: int = 2, k: int = 1000, score: str = "leverage", row_limit: int | None = None) -> DataFrame:
    """(ev, gap, sup, exp, leverage, freq): exact patterns of size l without a budget. score='confidence' ranks by the share of prefix occurrences that go on."""
    found = mine.top_patterns(seq, l, 2**31 - 1 if score == "confidence" else k, L, delta, 1, match="exact", theta0=min_support, theta_fixed=min_support, row_limit=row_limit)
    if score != "confidence":
        return found.patterns
    if l > 2:
        before = found.levels[-1].select(F.col("ev").alias("p_ev"), F.col("gap").alias("p_gap"), F.col("sup").alias("p_sup")) if len(found.levels) == l - 2 else None
        if before is None:
            return found.patterns.limit(0).withColumn("confidence", F.lit(0.0))
    else:
        before = seq.groupBy("sym").agg(F.countDistinct("t").alias("p_sup")).select(F.array("sym").alias("p_ev"), F.array().cast("array<bigint>").alias("p_gap"), "p_sup")
    rows = found.patterns.withColumn("p_ev", F.slice("ev", 1, l - 1)).withColumn("p_gap", F.expr("slice(gap, 1, size(gap) - 1)")).join(before, ["p_ev", "p_gap"])
    rows = rows.withColumn("confidence", F.col("sup") / F.col("p_sup")).withColumn("freq", F.col("confidence"))
    return rows.orderBy(F.desc("confidence"), F.desc("sup"), "text").limit(k).drop("p_ev", "p_gap")


def rules(seq: DataFrame, delta: int, L: int, min_support: int = 2) -> DataFrame:
    """(antecedent, consequent, lag, sup, confidence) of pairs."""
    rows = episodes(seq, 2, delta, L, min_support, k=2**31 - 1, score="confidence")
    return rows.select(F.col("ev")[0].alias("antecedent"), F.col("ev")[1].alias("consequent"), F.col("gap")[0].alias("lag"), "sup", "confidence")


__all__ = ["budget", "episodes", "rules"]
