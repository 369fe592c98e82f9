"""Frequent sets over windows against FP-growth."""

from __future__ import annotations

import random
import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from gapmine.operators.baselines import itemsets, surrogate


@pytest.mark.parametrize("share", [0.05, 0.2])
def test_same_sets_as_fp_growth(spark, monkeypatch, share):
    draw = random.Random(4)
    seq = spark.createDataFrame(sorted({(draw.choice([0, 0, 1, 2, 3, 4]), draw.randrange(80)) for _ in range(170)}), "sym int, t long")
    run = lambda: surrogate.window_itemsets(seq, 3, share).select(F.array_join("items", " "), "freq")
    on_bits = [tuple(r) for r in run().collect()]
    monkeypatch.setattr(itemsets, "MOST_BITS", 0)
    assert sorted(on_bits) == sorted(tuple(r) for r in run().collect())
    assert max(len(text.split()) for text, _ in on_bits) >= 3


def test_sets_of_many_frequent_items(spark):
    """Where most items are in most baskets, no tree of baskets is built."""
    seq = spark.range(64).selectExpr("id * 2 as t", "explode(sequence(0, 31)) as sym").filter("(sym * 7 + t * 11 + sym * t) % 3 > 0").select("sym", "t")
    found = surrogate.window_itemsets(seq, 1, 0.5)
    assert "FlatMapGroupsInArrow" in found._jdf.queryExecution().toString()
    assert found.filter("size(items) = 1").count() == seq.groupBy("sym").count().filter("count >= 32").count()


def test_sets_are_grown_in_bounded_memory():
    """All sets of four hold, those of five are tried and fail: 280,000 of them, with 500 bytes of bits each."""
    held = np.random.default_rng(3).random((120, 16_000)) < 0.5
    held[[0, 1]] = np.arange(16_000) % 4 == 0
    found = []
    tracemalloc.start()
    itemsets._grow(held, 0, 1, np.arange(2, 120), 900, lambda sets, freqs: found.append(sets.shape))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert sum(n for n, size in found if size == 4) > 6500 and all(size <= 4 for _, size in found)
    assert peak < 80_000_000
