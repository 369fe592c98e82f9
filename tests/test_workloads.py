"""Comparison queries whose helpers had tests, but not they themselves."""

from __future__ import annotations

import math
import threading

import pytest

from gapmine.functions import metrics
from gapmine.operators import counts, forest, mine, sqlgen
from gapmine.queries import mining, relational, workloads


def test_memory_slopes(spark, sf_dir, monkeypatch):
    """Bytes that grow with M times T have slope one against either."""
    rows = [(t, m, 0.0, 0.0, 0, int(10 * t * m), 0.0, 0.0) for t in (5.0, 10.0) for m in (2000, 4000, 8000)]
    schema = "seconds_of_data double, M long, predicted_time double, predicted_space double, posting_rows long, posting_bytes long, bit_bytes double, seconds double"
    monkeypatch.setattr(workloads, "cost_model", lambda spark, d: spark.createDataFrame(rows, schema))
    slopes = {r["against"]: r["slope"] for r in workloads.memory_slope(spark, sf_dir).collect()}
    assert len(slopes) == 5 and all(v == pytest.approx(1.0) for v in slopes.values())


def test_a_budget_that_holds_nothing_is_an_outcome(spark, sf_dir):
    row = workloads.accuracy(spark, sf_dir, "s1", bits=1.0).first()
    assert row["status"].startswith("out of memory") and row["ndcg"] is None


def test_no_nodes_have_no_saving(spark):
    none = spark.createDataFrame([], "pid long, ev array<int>, gap array<bigint>")
    row = forest.space_reduction(none).first()
    assert (row["flat"], row["shared"]) == (0, 0) and math.isnan(row["saving"])


def test_what_a_budget_keeps_is_broadcast():
    text = lambda dialect: sqlgen.mining_sql("SELECT 1 AS sym, 1 AS t", 3, 10, 4, 3, 1, dialect=dialect, M=100)
    assert "BROADCAST(k, q)" in text("spark") and "BROADCAST" not in text("duckdb")


def test_sql_engine_has_a_row_for_a_block_of_windows(spark):
    """Windows on both sides of zero and of a block's edge: the counts of the row-wise text, from a row per symbol and block."""
    rows = "SELECT CAST(id * id % 7 AS INT) AS sym, id + x AS t FROM range(-700, 700) CROSS JOIN (VALUES (0), (2)) v(x) WHERE id % 5 <> 3"
    spark.sql(f"SELECT DISTINCT sym, t FROM ({rows})").createOrReplaceTempView("blocks_in")
    for match, tolerance in (("cumulative", 2), ("disjoint", 2), ("exact", 1)):
        ctes = ["seq AS (SELECT sym, t FROM blocks_in)", *sqlgen.mining_ctes(2, 6, 4, tolerance, dialect="spark", match=match)]
        seq = spark.table("blocks_in")
        found = spark.sql("WITH " + ", ".join(ctes) + f" SELECT array(s1, s2) AS ev, array(g1 * {tolerance}) AS gap, sup FROM c2")
        wanted = mine.top_patterns(seq, 2, 10**6, 6, 4, tolerance, match=match).patterns.select("ev", "gap", "sup")
        assert found.count() > 20 and found.exceptAll(wanted).isEmpty() and wanted.exceptAll(found).isEmpty()
    assert spark.sql("WITH " + ", ".join(ctes) + " SELECT * FROM st").count() <= 7 * (1400 // 512 + 2)


def test_random_patterns_use_the_symbols_of_the_events(spark, sf_dir):
    texts = [r["text"] for r in workloads.baseline_random(spark, sf_dir).collect()]
    assert max(int(x) for t in texts for x in t.split("|")[0].split(",")) >= 50


@pytest.mark.parametrize("name", ["cte_recursive", "engine_bitmap_triples", "explode_rows", "ndcg_fractional_ties", "planted_truth", "recall_at_n", "relaxations_cumulative", "relaxations_per_gap", "values_inline"])
def test_queries_read_a_table(name, spark, sf_dir):
    queries = mining.QUERIES | relational.QUERIES | workloads.QUERIES
    assert " parquet" in queries[name](spark, sf_dir)._jdf.queryExecution().toString()


def test_purity_joins_no_occurrence_with_its_rows(spark):
    """Occurrences carry their sessions: two joins find the three events, none follows."""
    seq = spark.createDataFrame([(0, 0, 1, 7), (1, 1, 2, 7), (2, 2, 3, 7), (1, 1, 4, 8), (2, 2, 5, None)], "sym int, t long, row long, session long")
    few = spark.createDataFrame([(0, [0, 1, 2], [1, 1])], "pid long, ev array<int>, gap array<long>")
    found = metrics.session_purity(seq, few, 1, 4)
    assert tuple(found.first()) == (4, 0.5)
    assert found._jdf.queryExecution().optimizedPlan().toString().count("Join") == 3


def test_trials_run_side_by_side(spark, sf_dir, monkeypatch):
    both = threading.Barrier(2, timeout=60)

    def ranking():
        both.wait()
        return spark.createDataFrame([([1, 2], [1], 1.0, 1)], "ev array<int>, gap array<long>, freq double, sup long")

    monkeypatch.setattr(workloads, "contenders", lambda *a: {"tolerant": {"x": ranking}, "random": {"y": ranking}})
    rows = workloads.trials(spark, sf_dir, "s1", ("tolerant", "random"), seeds=(1,), at_once=2).collect()
    assert [(r["method"], r["status"]) for r in rows] == [("tolerant", "ok"), ("random", "ok")]


def test_minings_of_a_span_share_what_no_budget_changes(spark, sf_dir, monkeypatch):
    """Pairs are counted once a span, not once a budget, where no seconds are shown; the figures are those of minings by themselves."""
    sizes, real = [], counts.Blocks.supports
    monkeypatch.setattr(counts.Blocks, "supports", lambda self, patterns, steps, size, *a: sizes.append(size) or real(self, patterns, steps, size, *a))
    monkeypatch.setattr(workloads, "BUDGETS", (2000, 10000))
    rows = [workloads.cost_model(spark, sf_dir, timed=timed).collect() for timed in (False, True)]
    assert (sizes.count(2), sizes.count(3)) == (2 + 4, 4 + 4)
    assert all((r["seconds"] is None) == (i == 0) for i, found in enumerate(rows) for r in found)
    assert [tuple(r)[:-1] for r in rows[0]] == [tuple(r)[:-1] for r in rows[1]] and len({r["posting_rows"] for r in rows[0]}) > 2


def test_shared_minings_find_what_each_finds_alone(spark, sf_dir):
    seq = mining.seq(spark, sf_dir)
    shared = mine.Shared(seq)
    for l, options in ((3, {"M": 3000}), (3, {"theta_fixed": 3}), (3, {"M": 6000, "match": "disjoint"}), (2, {"M": 3000})):
        both = [mine.top_patterns(seq, l, 20, 12, 11, 2, shared=x, **options) for x in (shared, None)]
        together, alone = [x.patterns.orderBy("text").collect() for x in both]
        assert together == alone and [s["candidates"] for s in both[0].stats] == [s["candidates"] for s in both[1].stats]
    assert shared.held
    shared.close()
    assert not shared.held
    with pytest.raises(ValueError, match="another sequence"):
        mine.top_patterns(mining.seq(spark, sf_dir), 3, 20, 12, 11, 2, shared=shared)
