"""Thresholds of every size and measure, numbering, and codes beyond 53 bits."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from gapmine.operators import mine, sequence
from gapmine.operators.baselines import assembly
from gapmine.plans import budget
from gapmine.queries import workloads
from gapmine.sources import tables


def test_fixed_thresholds_hold_at_the_last_size(spark):
    every = mine.top_patterns(tables.toy(spark), 3, 10_000, 4, 3, 2, theta0=1).patterns
    found = mine.top_patterns(tables.toy(spark), 3, 10_000, 4, 3, 2, theta0=1, theta_fixed=2)
    assert found.patterns.agg(F.min("sup")).first()[0] == 2 and 0 < found.patterns.count() < every.count() and found.stats[-1]["theta"] == 2


@pytest.mark.parametrize("l", [2, 3])
def test_measures_bound_the_last_size(spark, l):
    every = mine.top_patterns(tables.toy(spark), l, 10_000, 4, 3, 2, freq="leverage", theta0=-100).patterns
    some = mine.top_patterns(tables.toy(spark), l, 10_000, 4, 3, 2, freq="leverage", theta0=1).patterns
    assert some.agg(F.min("leverage")).first()[0] >= 1 and 0 < some.count() < every.count()


def test_codes_beyond_53_bits(spark):
    """Symbols up to 400 million: parents are symbols: codes of triples pass 2^53; the patterns are those of small symbols."""
    rows = [(s, 10 * n + j) for n in range(6) for j, s in enumerate((1, 2, 3))] + [(4, 3), (5, 70), (3, 75)]
    step = 80_000_000
    near = lambda m: mine.top_patterns(spark.createDataFrame([(s * m - 1, t) for s, t in rows], "sym int, t long"), 3, 100, 5, 4, 1, match="exact").patterns
    small = {tuple(r["ev"]): r["sup"] for r in near(1).collect()}
    large = {tuple((e + 1) // step - 1 for e in r["ev"]): r["sup"] for r in near(step).collect()}
    assert small == large and len(small) > 0


def test_too_many_codes_are_refused(spark, monkeypatch):
    monkeypatch.setattr(mine, "MOST_CODES", 10)
    with pytest.raises(budget.BudgetExceeded):
        mine.top_patterns(tables.toy(spark), 3, 10, 4, 3, 1)


def test_numbers_without_gaps(spark):
    rows = spark.range(1000).select((F.col("id") * 7919 % 1009).alias("v")).repartition(7)
    got = sorted((r["v"], r["n"]) for r in sequence.numbered(rows, "v", "n").collect())
    assert [n for _, n in got] == list(range(1000))
    assert sequence.numbered(rows.limit(0), "v", "n").count() == 0


def test_encode_keeps_other_columns(spark):
    df = spark.createDataFrame([("x", "l1", 5, 9), ("y", "l2", 6, 9), (None, "l3", 7, 9)], "k string, label string, v int, sym int")
    out, words = sequence.encode(df, "k")
    assert out.columns == ["k", "label", "v", "sym"] and sorted(tuple(r) for r in out.collect()) == [("x", "l1", 5, 0), ("y", "l2", 6, 1)]
    assert sorted(tuple(r) for r in words.collect()) == [(0, "x"), (1, "y")]


def test_assemblies_are_whole_or_out_of_memory(spark):
    seq = tables.toy(spark)
    assert assembly.detect(seq, 3, 2, alpha=1.0, preset="binomial_none").count() > 0
    with pytest.raises(budget.BudgetExceeded):
        assembly.detect(seq, 3, 2, alpha=1.0, preset="binomial_none", row_limit=1)


def test_trade_off_and_data_need(spark):
    rows = spark.createDataFrame([("s", 10.0, "a", "x", 0.9, 1.0), ("s", 10.0, "b", "x", 0.5, 2.0), ("s", 10.0, "c", "x", 1.0, 3.0), ("s", 5.0, "a", "x", 0.8, 1.0), ("s", 5.0, "c", "x", 0.95, 3.0)], "setting string, seconds_of_data double, method string, trial string, ndcg double, seconds double")
    got = {(r["method"], r["seconds_of_data"]): r["dominated"] for r in workloads.trade_off(rows).collect()}
    assert got == {("a", 10.0): False, ("b", 10.0): True, ("c", 10.0): False, ("a", 5.0): False, ("c", 5.0): False}
    assert {r["method"]: r["seconds_of_data"] for r in workloads.data_need(rows).collect()} == {"a": 10.0, "b": None, "c": 5.0}
