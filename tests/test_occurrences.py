"""Occurrences of given patterns on bit vectors against rows."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from gapmine.operators import occurrences
from gapmine.operators.baselines import assembly, surrogate


def by_rows(copies, wanted):
    steps = wanted.select("pid", F.posexplode("ev").alias("j", "sym"), "gap", F.size("ev").alias("n")).withColumn("off", F.aggregate(F.slice("gap", 1, F.col("j")), F.lit(0).cast("long"), lambda a, g: a + g))
    hits = copies.join(steps, "sym").select("copy", "pid", "n", "j", (F.col("t") - F.col("off")).alias("wid"))
    whole = hits.groupBy("copy", "pid", "wid", "n").agg(F.countDistinct("j").alias("c")).filter("c = n")
    return {tuple(r) for r in whole.groupBy("copy", "pid").agg(F.count("*")).collect()}


@pytest.fixture(scope="module")
def made(spark):
    draw = random.Random(2)
    seq = spark.createDataFrame(sorted({(draw.randrange(5), draw.randrange(-50, 400)) for _ in range(700)}), "sym int, t long")
    rows = [(n, draw.sample(range(6), size), [draw.randrange(4) for _ in range(size - 1)]) for n, size in enumerate([2] * 20 + [3] * 20 + [4] * 5)]
    return seq, spark.createDataFrame(rows, "pid long, ev array<int>, gap array<long>").persist()


@pytest.mark.parametrize("block", [64, 2**18])
def test_copies_are_those_of_the_rows(spark, monkeypatch, made, block):
    """No occurrence is lost or doubled at the ends of blocks, and the hash is Spark's."""
    monkeypatch.setattr(occurrences, "BLOCK_WINDOWS", block)
    seq, wanted = made
    want = by_rows(surrogate.jittered(seq, 7, 3), wanted)
    assert {tuple(r) for r in occurrences.exact(seq, wanted, 7, 3, 11).select("copy", "pid", "sup").collect()} == want and len(want) > 100
    assert {tuple(r) for r in occurrences.exact(seq, wanted).select("copy", "pid", "sup").collect()} == by_rows(seq.withColumn("copy", F.lit(0)), wanted)


@pytest.mark.parametrize("kind", ["assembly", "surrogate"])
def test_no_row_for_each_event_of_each_pattern(spark, made, kind):
    """The competitors join no patterns with the events."""
    seq, _ = made
    run = assembly.detect(seq, 3, 3, alpha=1.0, preset="binomial_none") if kind == "assembly" else surrogate.test(seq, 3, 4, 3, min_support=2, dither=2, n_surrogates=5)
    plan = run._jdf.queryExecution().toString()
    assert "FlatMapGroupsInArrow" in plan and "posexplode" not in plan
