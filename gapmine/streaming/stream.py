"""The surrounding operators on streams: counts, sessions, pair support, tracked patterns, re-mining."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import mine

EVENT_SCHEMA = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def events_of(spark, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of event files, with zoned times for watermarks."""
    rows = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("sym", F.get_json_object("props", "$.k").cast("int"))


def binned_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events per window and symbol, tumbling or sliding; rows behind the watermark are dropped."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(window.alias("w"), "sym").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "sym", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", key: str = "user_id", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), key).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def once_per_bin(events: DataFrame, width: str = "15 minutes", late: str = "10 minutes") -> DataFrame:
    """One row per symbol and bin, within the watermark."""
    return events.withColumn("bin", F.window("ts", width)["start"]).withWatermark("bin", late).dropDuplicatesWithinWatermark(["sym", "bin"])


def pair_support(events: DataFrame, span_s: int = 3600, late: str = "10 minutes") -> DataFrame:
    """(a, b, ta, tb): pairs of different symbols within span_s seconds. A stream-stream join needs an equal key, so events meet by segment of
    time, the later ones copied to the segment before; watermarks and the range bound the state."""
    seg = F.floor(F.unix_micros("ts") / (span_s * 1_000_000)).cast("long")
    a = events.select(F.col("sym").alias("a"), F.col("ts").alias("ta"), seg.alias("seg_a")).withWatermark("ta", late)
    b = events.select(F.col("sym").alias("b"), F.col("ts").alias("tb"), F.explode(F.array(seg, seg - 1)).alias("seg_b")).withWatermark("tb", late)
    return a.join(b, F.expr(f"seg_a = seg_b AND tb >= ta AND tb <= ta + INTERVAL {span_s} SECONDS AND a <> b")).select("a", "b", "ta", "tb")


def track(events: DataFrame, patterns: list[tuple[list[int], list[int]]], width_us: int, I: int, shards: int = 16) -> DataFrame:
    """(shard, pattern, n): running counts of starts of given relaxed patterns.

    Patterns are dealt over shards, and each shard keeps the bins of the last span of its own symbols only, so state is bounded by the
    patterns' span, not by the stream. A start counts once, when a later bin shows that its span is over."""
    longest = max((sum(g) for _, g in patterns), default=0) + I
    own = {k: [(n, p) for n, p in enumerate(patterns) if n % shards == k] for k in range(shards)}
    wanted = {k: sorted({s for _, (ev, _) in own[k] for s in ev}) for k in own}
    routes = [(k, s) for k, symbols in wanted.items() for s in symbols]
    spark = events.sparkSession
    table = spark.createDataFrame(routes or [(0, -1)], "shard int, sym int")
    rows = events.join(F.broadcast(table), "sym").select("shard", "sym", F.floor(F.unix_micros("ts") / width_us).cast("long").alias("t"))

    def starts(seen: dict[int, set[int]], last: int, done: int) -> Callable[[list[int], list[int]], int]:
        def count(ev: list[int], gap: list[int]) -> int:
            n = 0
            for t in seen.get(ev[0], ()):
                if done < t + longest <= last:
                    total, ok = 0, True
                    for e, g in zip(ev[1:], gap):
                        total += g
                        ok = ok and any(o >= 0 and t + o in seen.get(e, ()) for o in range(total - I, total + I))
                    n += ok
            return n

        return count

    def update(key: tuple[int], batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        kept, counts, done = state.get if state.exists else ("", "", -(2**62))
        seen: dict[int, set[int]] = {}
        for part in filter(None, kept.split(";")):
            s, times = part.split(":")
            seen[int(s)] = {int(x) for x in times.split(",")}
        totals = {int(k): int(v) for k, v in (x.split(":") for x in filter(None, counts.split(";")))}
        last = done
        for batch in batches:
            for s, t in zip(batch["sym"].tolist(), batch["t"].tolist()):
                seen.setdefault(s, set()).add(t)
                last = max(last, t)
        count = starts(seen, last, done)
        for n, (ev, gap) in own[key[0]]:
            totals[n] = totals.get(n, 0) + count(ev, gap)
        seen = {s: {t for t in times if t + longest > last} for s, times in seen.items()}
        state.update((";".join(f"{s}:{','.join(map(str, sorted(v)))}" for s, v in seen.items() if v), ";".join(f"{k}:{v}" for k, v in totals.items()), last))
        yield pd.DataFrame({"shard": [key[0]] * len(totals), "pattern": list(totals), "n": list(totals.values())})

    return rows.groupBy("shard").applyInPandasWithState(update, "shard int, pattern int, n long", "kept string, counts string, done long", "update", GroupStateTimeout.NoTimeout)


def remine(sink: Callable[[DataFrame, int], Any], l: int, k: int, L: int, delta: int, I: int, width_us: int, horizon_path: str, **options) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: adds the batch to a stored horizon and mines it anew; sink gets (patterns, batch number)."""

    def run(batch: DataFrame, number: int) -> None:
        binned = batch.select("sym", F.floor(F.unix_micros("ts") / width_us).cast("long").alias("t")).withColumn("batch", F.lit(number))
        binned.write.mode("overwrite").parquet(f"{horizon_path}/batch={number}-rows")
        seq = batch.sparkSession.read.schema("sym int, t long").option("recursiveFileLookup", "true").parquet(horizon_path)
        sink(mine.top_patterns(seq, l, k, L, delta, I, **options).patterns, number)

    return run
