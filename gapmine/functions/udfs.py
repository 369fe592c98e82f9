"""Functions for SQL and for grouped use: registered names, a table function, and the miner per small sequence."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import tails


def register(spark: SparkSession) -> None:
    """tail_pvalue (pandas), relaxations (table function), relaxed_gap and expected_support (SQL) in this session."""
    spark.udf.register("tail_pvalue", F.pandas_udf(tails.tail_series("poisson"), "double"))
    spark.udtf.register("relaxations", F.udtf(Relaxations, returnType="gap array<bigint>"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION relaxed_gap(o BIGINT, i BIGINT) RETURNS ARRAY<BIGINT> RETURN array(floor(o / i) * i, floor(o / i) * i + i)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION expected_support(a BIGINT, b BIGINT, t BIGINT) RETURNS DOUBLE RETURN t * ((a / t) * (b / t))")


class Relaxations:
    """Rows of the relaxed gap lists of an instance (times, tolerance)."""

    def eval(self, times: list, tolerance: int) -> Iterator[tuple]:
        found: list[list[int]] = [[]]
        for t in times[1:]:
            low = (t - times[0]) // tolerance * tolerance
            found = [g + [x - sum(g)] for g in found for x in (low, low + tolerance) if x - sum(g) >= 0]
        for g in found:
            yield (g,)


def ndcg_of(n: int):
    """A grouped pandas function (score, relevant) -> NDCG@n with fractional ties."""

    def ndcg(score: pd.Series, relevant: pd.Series) -> float:
        order = score.sort_values(ascending=False, kind="stable").index
        s, r = score.loc[order].tolist(), relevant.loc[order].astype(int).tolist()
        discount = [1 / math.log2(i + 2) if i < n else 0.0 for i in range(len(s))]
        gain, i = 0.0, 0
        while i < len(s):
            j = i
            while j < len(s) and s[j] == s[i]:
                j += 1
            gain += sum(r[i:j]) * sum(discount[i:j]) / (j - i)
            i = j
        ideal = sum(1 / math.log2(i + 2) for i in range(min(n, sum(r))))
        return gain / ideal if ideal else 0.0

    return F.pandas_udf(ndcg, "double")


def mine_each(df: DataFrame, group: str, delta: int, I: int, theta: int = 2) -> DataFrame:
    """(group, s1, s2, gap, sup): relaxed pairs of many small sequences, one group at a time in memory."""

    def pairs(rows: pd.DataFrame) -> pd.DataFrame:
        at: dict[tuple, set] = {}
        by_time = rows.drop_duplicates(["sym", "t"])[["sym", "t"]].values.tolist()
        for a, ta in by_time:
            for b, tb in by_time:
                if a != b and 0 <= tb - ta <= delta:
                    low = (tb - ta) // I * I
                    for g in (low, low + I):
                        if g <= delta:
                            at.setdefault((a, b, g), set()).add(ta)
        found = [(rows[group].iloc[0], int(a), int(b), int(g), len(w)) for (a, b, g), w in at.items() if len(w) >= theta]
        return pd.DataFrame(found, columns=[group, "s1", "s2", "gap", "sup"])

    return df.groupBy(group).applyInPandas(pairs, f"{group} {dict(df.dtypes)[group]}, s1 int, s2 int, gap long, sup long")
