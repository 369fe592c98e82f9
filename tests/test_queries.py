"""Registered queries against their SQL twins, on the smallest tables."""

from __future__ import annotations

import pytest

from gapmine.queries import mining, relational, scalar, workloads

CASES = {name: (module.QUERIES[name], module.ORACLES[name]) for module in (mining, relational, scalar, workloads) for name in module.ORACLES}


@pytest.mark.parametrize("name", sorted(CASES))
def test_agrees_with_sql(name, spark, sf_dir, agree):
    run, sql = CASES[name]
    agree(run(spark, sf_dir), sql)


def test_entry_runs(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_planted_patterns_are_found(spark):
    """At 100 s of data the five planted patterns of the variation-free setting come first."""
    row = workloads.accuracy(spark, "/root/testdata/sf0.01", "s1", bits=1e8).first()
    assert row["ndcg"] == pytest.approx(1.0)
