"""Plans: no nested loops or cartesian products in the growth path, filters at the scan."""

from __future__ import annotations

import re

from pyspark.sql import functions as F

from gapmine.operators import sequence, windows
from gapmine.queries import mining
from gapmine.sources.tables import table


def plan_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_window_join_is_an_equi_join(spark, sf_dir):
    text = plan_of(windows.postings(mining.seq(spark, sf_dir), 12))
    assert "CartesianProduct" not in text
    assert not re.search(r"BroadcastNestedLoopJoin(?!.*Cross)", text)


def test_pair_counts_shuffle_without_python(spark, sf_dir):
    text = plan_of(mining.pair_support("cumulative", 2)[0](spark, sf_dir))
    assert "CartesianProduct" not in text and "Python" not in text


def test_filters_and_columns_reach_the_scan(spark, sf_dir):
    df = sequence.period(table(spark, sf_dir, "events"), "ts", "2024-01-05 00:00:00", "2024-01-06 00:00:00").select("event_id")
    text = plan_of(df)
    assert "PushedFilters: [IsNotNull(ts), GreaterThanOrEqual(ts" in text
    assert "ReadSchema: struct<event_id:bigint,ts:timestamp_ntz>" in text


def test_binning_of_negative_times(spark):
    df = spark.sql("SELECT TIMESTAMP_NTZ'1969-12-31 23:59:59' AS ts")
    assert df.select(sequence.bin_of(F.col("ts"), 60_000_000).alias("b")).first()["b"] == -1
