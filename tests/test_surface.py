"""Streams, functions, sources and sinks."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from gapmine.functions import udfs
from gapmine.operators import mine, windows
from gapmine.sources import sinks, tables
from gapmine.streaming import stream


@pytest.fixture(scope="module")
def files(spark, sf_dir, tmp_path_factory):
    """events in five files, in order of time."""
    path = str(tmp_path_factory.mktemp("events") / "in")
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    for k in range(5):
        e.filter(F.floor(F.col("event_id") / 200) == k).coalesce(1).write.mode("append").parquet(path)
    return path


def replay(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


def test_counts_equal_the_batch(spark, sf_dir, files):
    got = replay(stream.binned_counts(stream.events_of(spark, files), late="2 days"), "counts", "complete")
    batch = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("sym", F.get_json_object("props", "$.k").cast("int"))
    want = stream.binned_counts(batch)
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}


def test_late_rows_are_dropped(spark, files, tmp_path):
    late = str(tmp_path / "late")
    old = spark.read.parquet(files)
    old.filter("event_id < 900").coalesce(1).write.mode("append").parquet(late)
    import time

    time.sleep(1.1)
    old.filter("event_id >= 900").coalesce(1).write.mode("append").parquet(late)
    time.sleep(1.1)
    old.filter("event_id < 5").coalesce(1).write.mode("append").parquet(late)
    got = replay(stream.binned_counts(stream.events_of(spark, late), late="10 minutes"), "late_counts")
    assert got.agg(F.sum("n")).first()[0] <= 1000


def test_sessions_and_pairs(spark, files):
    s = replay(stream.sessions(stream.events_of(spark, files), "6 hours"), "sessions_out")
    assert s.count() > 0
    p = replay(stream.pair_support(stream.events_of(spark, files), 3600, late="1 day"), "pairs_out")
    assert p.filter("a = b").count() == 0 and p.count() > 0


def test_tracked_patterns(spark, files):
    width, I = 900_000_000, 2
    seq = spark.read.parquet(files).select(F.get_json_object("props", "$.k").cast("int").alias("sym"), F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / width).cast("long").alias("t"))
    top = mine.top_patterns(seq, 2, 5, 12, 10, I).patterns.collect()
    patterns = [(list(r["ev"]), list(r["gap"])) for r in top]
    out = replay(stream.track(stream.events_of(spark, files), patterns, width, I, shards=2), "tracked", "update")
    got = {r["pattern"]: r["n"] for r in out.groupBy("pattern").agg(F.max("n").alias("n")).collect()}
    for n, r in enumerate(top):
        assert r["sup"] - 2 <= got[n] <= r["sup"] + 2


def test_functions_in_sql(spark):
    udfs.register(spark)
    assert spark.sql("SELECT relaxed_gap(5L, 2L) AS g").first()["g"] == [4, 6]
    assert spark.sql("SELECT expected_support(2L, 4L, 8L) AS e").first()["e"] == pytest.approx(1.0)
    assert spark.sql("SELECT tail_pvalue(0, 1.0D, 5) AS p").first()["p"] == pytest.approx(1.0)
    rows = spark.sql("SELECT gap FROM relaxations(array(0L, 1L, 3L), 2)").collect()
    assert {tuple(r["gap"]) for r in rows} == {(0, 2), (0, 4), (2, 0), (2, 2)}
    df = spark.createDataFrame([(1, 3.0, 1), (1, 2.0, 0), (1, 2.0, 1)], "g int, s double, r int")
    assert 0 < df.groupBy("g").agg(udfs.ndcg_of(5)("s", "r").alias("x")).first()["x"] <= 1


def test_pairs_of_small_sequences(spark):
    toy = tables.toy(spark).withColumn("g", F.lit(1))
    got = {(r["s1"], r["s2"], r["gap"], r["sup"]) for r in udfs.mine_each(toy, "g", 3, 2).collect()}
    want = {(*map(int, r["text"].split("|")[0].split(",")), int(r["text"].split("|")[1]), r["sup"]) for r in mine.top_patterns(tables.toy(spark), 2, 1000, 4, 3, 2).patterns.collect()}
    assert got == want


def test_sources_and_sinks(spark, tmp_path):
    spark.dataSource.register(sinks.PulseSource)
    pulses = spark.read.format("pulses").option("rows", 500).option("symbols", 7).load()
    assert pulses.count() == 500 and pulses.agg(F.max("sym")).first()[0] == 6
    found = mine.top_patterns(tables.toy(spark), 2, 20, 4, 3, 1).patterns
    sinks.save_patterns(found, str(tmp_path / "p"))
    sinks.save_patterns(found, str(tmp_path / "j"), "json")
    assert spark.read.parquet(str(tmp_path / "p")).count() == spark.read.text(str(tmp_path / "j")).count() == found.count()
    (tmp_path / "log.csv").write_text("sym,ts\nA,2024-01-01 00:00:00\nB,not a time\n")
    rows = tables.event_log(spark, str(tmp_path / "log.csv"), "csv").collect()
    assert [r["sym"] for r in rows] == ["A", "B"] and rows[1]["_corrupt"] is not None
    (tmp_path / "log.txt").write_text("A\t2024-01-01 00:00:00\n")
    assert tables.event_log(spark, str(tmp_path / "log.txt"), "text").first()["ts"] is not None


def test_windows_as_a_bucketed_table(spark):
    sinks.save_windows(windows.postings(tables.toy(spark), 4), "toy_windows", 4)
    assert spark.table("toy_windows").count() == windows.postings(tables.toy(spark), 4).count()
    spark.sql("DROP TABLE toy_windows")
