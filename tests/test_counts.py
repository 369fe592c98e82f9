"""Supports on bit vectors against the enumeration of windows."""

from __future__ import annotations

import random

import pytest

from gapmine.operators import counts, mine
from gapmine.operators.baselines import plain


@pytest.mark.parametrize("match,I,edge", [("cumulative", 2, "all"), ("disjoint", 2, "all"), ("exact", 1, "complete")])
def test_blocks_lose_no_window(spark, monkeypatch, match, I, edge):
    """Blocks of 64 windows: patterns that reach over a block's end count once."""
    monkeypatch.setattr(counts, "BLOCK_WINDOWS", 64)
    draw = random.Random(5)
    rows = {(draw.randrange(4), draw.randrange(-40, 300)) for _ in range(260)}
    seq = spark.createDataFrame(sorted(rows), "sym int, t long")
    found = mine.top_patterns(seq, 3, 10**6, 6, 4, I, match=match, edge=edge).patterns
    want = plain.enumerate_patterns(seq, 3, 6, 4, I, match, edge).filter("sup >= 2")
    text = lambda df: {(tuple(r["ev"]), tuple(r["gap"]), r["sup"]) for r in df.collect()}
    pairs = {(tuple(r["ev"]), tuple(r["gap"])) for r in plain.enumerate_patterns(seq, 2, 6, 4, I, match, edge).filter("sup >= 2").collect()}
    assert text(found) == {x for x in text(want) if (x[0][1:], x[1][1:]) in pairs and (x[0][:2], x[1][:1]) in pairs}


@pytest.mark.parametrize("options", [{"cap": "literal"}, {"closed_span": True}, {"suffix_check": False}, {"distinct_events": False}, {"freq": "leverage", "theta0": 1}, {"M": 150}])
def test_both_ways_of_counting_agree(spark, monkeypatch, options):
    draw = random.Random(7)
    seq = spark.createDataFrame(sorted({(draw.randrange(5), draw.randrange(90)) for _ in range(120)}), "sym int, t long")
    run = lambda: {(r["text"], r["sup"]) for r in mine.top_patterns(seq, 4, 10**4 if "M" not in options else 20, 6, 4, 2, **options).patterns.collect()}
    on_bits = run()
    monkeypatch.setattr(counts, "MOST_PAIRS", 0)
    assert on_bits and on_bits == run()


def test_dense_windows_need_no_rows_of_windows(spark):
    """All symbols in all bins: ten million windows of triples, counted without a row for each."""
    seq = spark.range(100).selectExpr("id as t", "explode(sequence(0, 19)) as sym").select("sym", "t")
    found = mine.top_patterns(seq, 3, 5, 6, 5, 1, theta_fixed=90)
    assert found.stats[-1]["posting_rows"] > 10_000_000
    assert found.patterns.count() == 5


@pytest.mark.parametrize("options", [{"theta_fixed": 3}, {"theta0": 2, "freq": "leverage", "rank": "lift"}, {"rank": "support"}])
def test_the_best_of_the_last_size_are_told_in_its_tasks(spark, monkeypatch, options):
    """What a task sends is at most k rows and ties, with the same ranking and figures as all candidates give."""
    draw = random.Random(3)
    seq = spark.createDataFrame(sorted({(draw.randrange(8), draw.randrange(120)) for _ in range(300)}), "sym int, t long")
    sent = []
    supports = counts.Blocks.supports
    monkeypatch.setattr(counts.Blocks, "supports", lambda self, *a: sent.append(supports(self, *a)) or sent[-1])
    run = lambda: mine.top_patterns(seq, 3, 10, 6, 4, 2, **options)
    found = run()
    told = sent[-1].filter("code >= 0").count()
    rows = [(r["text"], r["sup"], r["freq"]) for r in found.patterns.collect()]
    whole = {key: found.stats[-1][key] for key in ("candidates", "posting_rows", "kept")}
    monkeypatch.setattr(counts, "MEASURES", {})
    other = run()
    assert told < whole["candidates"] / 4
    assert sent[-1].count() >= whole["candidates"]
    assert sorted(rows) == sorted((r["text"], r["sup"], r["freq"]) for r in other.patterns.collect())
    assert whole == {key: other.stats[-1][key] for key in whole}
