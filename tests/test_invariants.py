"""Random small sequences: the miner against enumeration, engines against each other, and what must not matter."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from gapmine.operators import bitmap, mine, sqlgen
from gapmine.operators.baselines import plain


def sequence_of(seed: int) -> list[tuple[int, int]]:
    r = random.Random(seed)
    return sorted({(r.randrange(5), r.randrange(30)) for _ in range(45)}, key=lambda x: x[1])


@pytest.fixture(scope="module", params=[1, 2])
def rows(request):
    return sequence_of(request.param)


def mined(spark, rows, l, match="cumulative", **options):
    df = spark.createDataFrame(rows, "sym int, t long")
    return {(r["text"], r["sup"]) for r in mine.top_patterns(df, l, 10**6, 8, 4, 2, match=match, **options).patterns.collect()}


@pytest.mark.parametrize("match", ["cumulative", "disjoint", "exact"])
def test_equals_enumeration(spark, rows, match):
    df = spark.createDataFrame(rows, "sym int, t long")
    truth = plain.enumerate_patterns(df, 3, 8, 4, 2, match).filter("sup >= 2")
    want = {(r["x"], r["sup"]) for r in truth.select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("x"), "sup").collect()}
    assert mined(spark, rows, 3, match, suffix_check=False) == want
    assert mined(spark, rows, 3, match) <= want


def test_sql_engine_is_equal(spark, rows):
    spark.createDataFrame(rows, "sym int, t long").createOrReplaceTempView("rows_in")
    text = sqlgen.mining_sql("SELECT sym, t FROM rows_in", 3, 10**6, 8, 4, 2, dialect="spark")
    assert {(r["text"], r["sup"]) for r in spark.sql(text).collect()} == mined(spark, rows, 3)


def test_bitmap_engine_is_equal(spark, rows):
    df = spark.createDataFrame(rows, "sym int, t long")
    got = {(f"{r['s1']},{r['s2']},{r['s3']}|{r['g1'] * 2},{r['g2'] * 2}", r["sup"]) for r in bitmap.triples(df, 8, 4, 2).collect()}
    assert got == mined(spark, rows, 3)


def test_shift_order_and_partitions_do_not_matter(spark, rows):
    base = mined(spark, rows, 3)
    assert mined(spark, [(s, t + 1000) for s, t in rows], 3) == base
    assert mined(spark, [(s, t - 17) for s, t in rows], 3) == base
    assert mined(spark, rows[::-1], 3, partitions=3) == base


def test_bounds_hold(spark, rows):
    df = spark.createDataFrame(rows, "sym int, t long")
    found = mine.top_patterns(df, 4, 10, 8, 4, 2, M=160, keep=True)
    assert all(s["kept"] <= s["budget"] for s in found.stats)
    disjoint = dict(mined(spark, rows, 2, "disjoint", theta0=1))
    relaxed = dict(mined(spark, rows, 2, theta0=1))
    assert all(relaxed[k] >= v for k, v in disjoint.items())


def test_per_gap_relaxes_each_step(spark):
    rows = [(0, 0), (1, 1), (2, 3), (0, 10), (1, 11), (2, 13)]
    assert {t for t, _ in mined(spark, rows, 3, "per_gap")} >= {"0,1,2|0,2", "0,1,2|2,2", "0,1,2|0,4", "0,1,2|2,4"}
