"""Accuracy measures and tail probabilities."""

from __future__ import annotations

import itertools
import math

import pytest

from gapmine.functions import metrics, tails


def ranked(spark, rows):
    return spark.createDataFrame([(ev, float(f), 2, [1]) for ev, f in rows], "ev array<int>, freq double, sup long, gap array<bigint>")


def test_perfect_ranking_is_one(spark):
    rows = [([1, 2], 9), ([3, 4], 8), ([5, 6], 7)]
    truth = spark.createDataFrame([([2, 1],), ([3, 4],)], "ev array<int>")
    assert metrics.ndcg(ranked(spark, rows), truth, 5).first()["ndcg"] == pytest.approx(1.0)
    assert metrics.recall(ranked(spark, rows), truth, 2).first()["recall"] == pytest.approx(1.0)


def test_ties_are_the_mean_over_orders(spark):
    rows = [([1, 2], 9), ([3, 4], 5), ([5, 6], 5), ([7, 8], 5)]
    truth = {(3, 4), (7, 8)}
    want = []
    for order in itertools.permutations(rows[1:]):
        gains = [1 / math.log2(i + 2) for i, (ev, _) in enumerate([rows[0], *order][:2]) if tuple(ev) in truth]
        want.append(sum(gains))
    ideal = 1 + 1 / math.log2(3)
    t = spark.createDataFrame([([3, 4],), ([7, 8],)], "ev array<int>")
    assert metrics.ndcg(ranked(spark, rows), t, 2).first()["ndcg"] == pytest.approx(sum(want) / len(want) / ideal)


def test_empty_output_scores_zero(spark):
    t = spark.createDataFrame([([3, 4],)], "ev array<int>")
    assert metrics.ndcg(ranked(spark, []), t, 5).first()["ndcg"] == 0.0


@pytest.mark.parametrize("k, mean", [(0, 3.0), (1, 0.5), (5, 2.5), (3, 10.0), (30, 12.0), (200, 180.0)])
def test_poisson_tail(k, mean):
    want = 1 - sum(math.exp(i * math.log(mean) - mean - math.lgamma(i + 1)) for i in range(k))
    assert tails.poisson_tail(k, mean) == pytest.approx(want, rel=1e-6, abs=1e-12)


@pytest.mark.parametrize("k, n, p", [(0, 5, 0.2), (3, 10, 0.5), (9, 10, 0.1), (2, 40, 0.2), (11, 10, 0.5)])
def test_binomial_tail(k, n, p):
    want = sum(math.comb(n, i) * p**i * (1 - p) ** (n - i) for i in range(k, n + 1))
    assert tails.binomial_tail(k, n, p) == pytest.approx(want, rel=1e-9, abs=1e-15)


@pytest.mark.parametrize("match", ["cumulative", "exact"])
def test_counted_occurrences_are_those_listed(spark, match):
    """Rows without a session, several rows of a symbol and bin, sessions that come and go, and patterns of two sizes."""
    rows = [(i * i % 5, i * 7 % 23, i, None if i % 4 == 0 else i % 3) for i in range(120)] + [(1, 3, 500, 1), (1, 3, 501, 1), (4, 4, 502, None), (None, 3, 503, 1)]
    seq = spark.createDataFrame(rows, "sym int, t long, row long, session long")
    few = spark.createDataFrame([(0, [1, 4, 0], [1, 2]), (1, [4, 1, 4], [2, 1]), (2, [0, 1, 1], [0, 2])], "pid long, ev array<int>, gap array<long>")
    session = {r[2]: r[3] for r in rows}
    listed = metrics.instances(seq, few, 2, 6, match).collect()
    pure = sum(len({session[x] for x in r["rows"]} - {None}) == 1 for r in listed)
    assert tuple(metrics.session_purity(seq, few, 2, 6, match).first()) == (len(listed), pytest.approx(pure / len(listed))) and 0 < pure < len(listed)


def test_occurrences_of_full_bins_are_not_listed(spark):
    """Two thousand rows a bin make eight thousand million occurrences."""
    seq = spark.range(6000).selectExpr("CAST(id % 3 AS INT) AS sym", "id % 3 AS t", "id AS row", "id DIV 3 % 4 AS session")
    few = spark.createDataFrame([(0, [0, 1, 2], [1, 1])], "pid long, ev array<int>, gap array<long>")
    assert tuple(metrics.session_purity(seq, few, 1, 4).first()) == (2000**3, 4 / 64)
