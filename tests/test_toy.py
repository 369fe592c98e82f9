"""Golden values of the worked example."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from gapmine.functions import freq
from gapmine.operators import forest, mine, patterns, sequence, windows
from gapmine.plans import budget
from gapmine.sources.tables import toy


@pytest.fixture(scope="module")
def seq(spark):
    return toy(spark).cache()


def texts(result):
    return {(r["text"], r["sup"]) for r in result.patterns.collect()}


def test_span_and_supports(seq):
    assert sequence.span(seq) == 8
    sup = {r["sym"]: r["sup"] for r in freq.event_support(seq).collect()}
    assert sup == {0: 2, 1: 3, 2: 2, 3: 2, 4: 3, 5: 1}


def test_windows(seq):
    index = windows.postings(seq, 4).cache()
    assert windows.cardinality(index) == 23
    wids = lambda s, o: {r["wid"] for r in index.filter((F.col("sym") == s) & (F.col("off") == o)).collect()}
    assert wids(2, 0) == {0, 3} and wids(1, 1) == {0, 3, 6} and wids(4, 3) == {0, 1, 3}
    w3 = windows.content(seq, 3, 4).first()["events"]
    assert {(r["sym"], r["off"]) for r in w3} == {(2, 0), (4, 0), (1, 1), (3, 1), (4, 1), (0, 2), (4, 3), (5, 3)}


def test_occurrences_and_measures(spark, seq):
    assert sorted(tuple(r) for r in patterns.occurrences(seq, [2, 1, 4], [1, 2]).collect()) == [(0, 1, 3), (3, 4, 6)]
    row = spark.range(1).select(freq.expected_support(F.array(F.lit(2), F.lit(3), F.lit(3)), 8).alias("e")).first()
    assert row["e"] == pytest.approx(0.28125)
    lev, lift = spark.range(1).select(freq.leverage(F.lit(2), F.lit(0.28125)), freq.lift(F.lit(2), F.lit(0.28125))).first()
    assert lev == pytest.approx(1.71875) and lift == pytest.approx(7.111, abs=1e-3)


@pytest.mark.parametrize("mode, want", [("per_gap", {(0, 2), (2, 2), (0, 4), (2, 4)}), ("cumulative", {(0, 2), (0, 4), (2, 0), (2, 2)})])
def test_relaxations(spark, mode, want):
    rows = patterns.relaxations(spark.sql("SELECT array(0L, 1L, 3L) AS times"), 2, mode)
    assert {tuple(r["gap"]) for r in rows.collect()} == want


def test_exact_pairs_and_triples(seq):
    found = mine.top_patterns(seq, 3, 100, 4, 3, 1, match="exact", keep=True)
    names = "ABCDEF"
    pairs = {"".join(names[e] for e in r["ev"]) + str(r["gap"][0]) for r in found.levels[0].collect()}
    assert pairs == {"BD0", "BD3", "BE2", "CB1", "CE3", "DB0", "EA1", "EB1", "ED1"}
    assert {t for t, _ in texts(found)} == {"1,4,3|2,1", "2,1,4|1,2", "4,1,3|1,0", "4,3,1|1,0"}
    level = found.levels[0].join(found.postings[0], "pid")
    assert {r["wid"] for r in level.filter((F.col("ev")[0] == 2) & (F.col("ev")[1] == 1)).collect()} == {0, 3}


@pytest.mark.parametrize("I, delta, want", [(1, 2, [15, 14, 2]), (2, 2, [20, 30, 14]), (2, 3, [21, 31, 14])])
def test_counts_of_survivors(seq, I, delta, want):
    found = mine.top_patterns(seq, 4, 10_000, 4, delta, I)
    assert [s["kept"] for s in found.stats] == want


@pytest.mark.parametrize("options, want", [({"match": "disjoint"}, [13, 8, 2]), ({"cap": "literal", "delta": 2}, [20, 24, 12]), ({"suffix_check": False}, [21, 55, 84])])
def test_variants(seq, options, want):
    options = dict(options)
    found = mine.top_patterns(seq, 4, 10_000, 4, options.pop("delta", 3), 2, **options)
    assert [s["kept"] for s in found.stats] == want


def test_budget_of_two(seq):
    found = mine.top_patterns(seq, 4, 2, 4, 3, 1, match="exact", M=4, theta0=1, charge_postings=False)
    assert all(s["kept"] <= 2 for s in found.stats)
    assert found.stats[0]["theta"] == 3 and found.stats[0]["kept"] == 0
    kept = mine.top_patterns(seq, 4, 2, 4, 3, 1, match="exact", M=4, theta0=1, charge_postings=False, tie="keep_best")
    assert kept.stats[0]["kept"] == 2


def test_threshold_is_the_lowest_that_fits():
    steps = {0: 39, 1: 9}
    assert budget.threshold_of(steps, 9, 1, 1) == 2
    assert budget.threshold_of(steps, 8, 1, 1) == 3
    assert budget.threshold_of(steps, 48, 1, 1) == 1
    assert budget.threshold_of({}, 3, 2, 1) == 2


def test_level_budgets():
    assert budget.level_budget(2, 5, 10, 1000, 200, 50) == 400
    assert budget.level_budget(4, 5, 10, 1000, 200, 50) == 750
    assert budget.level_budget(5, 5, 10, 1000, 200, 50) == 10
    with pytest.raises(budget.BudgetExceeded):
        budget.level_budget(2, 5, 10, 100, 200, 50)


def test_forest_round_trip(seq):
    found = mine.top_patterns(seq, 3, 1000, 4, 3, 2).patterns.withColumn("pid", F.monotonically_increasing_id()).cache()
    nodes = forest.build(found).cache()
    back = {(tuple(r["ev"]), tuple(r["gap"])) for r in forest.paths(nodes).collect()}
    assert back == {(tuple(r["ev"]), tuple(r["gap"])) for r in found.collect()}
    keep = found.limit(3).select("pid")
    small = forest.compact(forest.prune_leaves(nodes, keep), 3)
    assert forest.paths(small).count() == 3
    flat, shared, saving = forest.space_reduction(found).first()
    assert flat == 3 * found.count() and saving == pytest.approx(100 * (1 - shared / flat))


def test_empty_and_odd_sequences(spark, seq):
    empty = spark.createDataFrame([], "sym int, t long")
    assert mine.top_patterns(empty, 3, 5, 4, 3, 1).patterns.count() == 0
    nulls = seq.unionByName(spark.createDataFrame([(None, 3), (1, None)], "sym int, t long"))
    assert texts(mine.top_patterns(nulls, 3, 100, 4, 3, 1)) == texts(mine.top_patterns(seq, 3, 100, 4, 3, 1))
    twice = seq.unionByName(seq)
    assert texts(mine.top_patterns(twice, 2, 100, 4, 3, 1)) == texts(mine.top_patterns(seq, 2, 100, 4, 3, 1))
    with pytest.raises(ValueError):
        mine.top_patterns(seq, 1, 5, 4, 3, 1)
