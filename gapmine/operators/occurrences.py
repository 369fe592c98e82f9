"""How often given patterns occur with exactly their gaps, in a sequence or in copies of it with moved events, on bit vectors.

Time is cut into blocks; an event is copied to each block whose occurrences reach it. A task sets one bit vector per symbol and offset that the patterns
ask for, and-s those of each pattern and counts; copies are made there, by the hash that Spark gives. What is shuffled are the events, the patterns
once per block, and one count per pattern, copy and block."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .counts import BLOCK_BYTES, BLOCK_WINDOWS, _lists

#: Bytes of the vectors that are gathered at once.
_BATCH = 32_000_000
_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turned(x: np.ndarray, bits: int) -> np.ndarray:
    return (x << np.uint64(bits)) | (x >> np.uint64(64 - bits))


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P3
    return h ^ (h >> np.uint64(32))


def hashed(columns: list[tuple[np.ndarray, bool]]) -> np.ndarray:
    """Spark's xxhash64 of integer columns; each with whether it is a bigint."""
    h = np.full(max(len(c) for c, _ in columns), 42, np.uint64)
    for column, wide in columns:
        x = np.asarray(column, np.int64).view(np.uint64)
        if wide:
            h = _mixed(_turned((h + _P5 + np.uint64(8)) ^ (_turned(x * _P2, 31) * _P1), 27) * _P1 + _P4)
        else:
            h = _mixed(_turned((h + _P5 + np.uint64(4)) ^ ((x & np.uint64(0xFFFFFFFF)) * _P1), 23) * _P2 + _P3)
    return h.view(np.int64)


def exact(seq: DataFrame, wanted: DataFrame, copies: int | None = None, dither: int = 0, seed: int = 0) -> DataFrame:
    """(copy, pid, sup): occurrences of the patterns (pid, ev, gap) in a sequence (sym, t), those that have any. copies: in so many copies, each event moved by up to
    `dither` bins either way by a hash of copy, symbol and time; absent: in the sequence itself, as copy 0."""
    move = dither if copies else 0
    spark = seq.sparkSession
    seq = seq.select("sym", "t").filter("sym is not null and t is not null").distinct()
    lo, hi, symbols, times = seq.agg(F.min("t"), F.max("t"), F.countDistinct("sym"), F.countDistinct("t")).first()
    reach = (wanted.agg(F.max(F.aggregate("gap", F.lit(0).cast("long"), lambda a, g: a + g))).first()[0] or 0) + 1
    schema = "copy int, pid long, sup long"
    if lo is None:
        return spark.createDataFrame([], schema)
    lo, span = lo - move, hi - lo + 1 + 2 * move
    slots = spark.sparkContext.defaultParallelism
    most = max(64, min(BLOCK_WINDOWS, math.ceil(times / (2 * slots)), BLOCK_BYTES * 8 // max(1, symbols * reach)))
    width = max(reach + 2 * move, math.ceil(most * span / times))
    blocks = (span - 1) // width + 1
    at = F.col("t") - F.lit(lo)
    of = lambda x: F.greatest(F.floor(x / F.lit(width)).cast("long"), F.lit(0).cast("long"))
    events = seq.select("sym", "t", F.explode(F.sequence(of(at - (reach - 1 + move)), of(at + move))).alias("block")).groupBy("block").agg(F.collect_list("sym").alias("ev"), F.collect_list("t").alias("at"))
    rows = events.select("block", F.lit(None).cast("long").alias("pid"), F.col("ev").cast("array<bigint>").alias("ev"), F.col("at").cast("array<bigint>").alias("at"))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block")
    rows = rows.unionByName(wanted.select(every, F.col("pid").cast("long").alias("pid"), F.col("ev").cast("array<bigint>").alias("ev"), F.col("gap").cast("array<bigint>").alias("at")))
    wide = tuple(seq.schema[c].dataType.simpleString() == "bigint" for c in ("sym", "t"))
    count = _counter(lo, width, copies, move, seed, wide)
    found = rows.repartition(min(blocks, 4096), "block").groupBy("block").applyInArrow(count, schema)
    return found.groupBy("copy", "pid").agg(F.sum("sup").alias("sup"))


def _counter(lo: int, width: int, copies: int | None, dither: int, seed: int, wide: tuple[bool, bool]):
    def count(key, table):
        first = lo + key[0].as_py() * width
        pids, ev, at = table["pid"], _lists(table["ev"]), _lists(table["at"])
        listed = np.flatnonzero(pids.is_valid().to_numpy())
        events = np.flatnonzero(pids.is_null().to_numpy())
        out: list[tuple[np.ndarray, ...]] = [(np.empty(0, np.int32), np.empty(0, np.int64), np.empty(0, np.int64))]
        done = lambda: pa.table(dict(zip(("copy", "pid", "sup"), (np.concatenate(x) for x in zip(*out)))))
        if not len(listed) or not len(events):
            return done()
        pids = pids.fill_null(0).to_numpy()
        syms, times = ev[events[0]], at[events[0]]
        sizes = np.array([len(ev[p]) for p in listed])
        steps_of = np.concatenate([np.stack([ev[p], np.concatenate([[0], np.cumsum(at[p])])], axis=1) for p in listed])
        # one vector per symbol and offset that occurs in a pattern
        steps, place = np.unique(steps_of, axis=0, return_inverse=True)
        place = place.ravel()
        starts = np.cumsum(sizes) - sizes
        by_offset = {off: steps[:, 1] == off for off in np.unique(steps[:, 1]).tolist()}
        for copy in range(copies or 1):
            s, t = syms, times
            if copies:
                t = t + np.mod(hashed([(np.full(len(t), copy), False), (s, wide[0]), (t, wide[1]), (np.full(len(t), seed), False)]), 2 * dither + 1) - dither
            wids = np.unique(t[(t >= first) & (t < first + width)])
            words = -(-len(wids) // 64)
            if not words:
                continue
            table_of = None
            if width <= 64 * BLOCK_WINDOWS:
                table_of = np.full(width, -1, np.int64)
                table_of[wids - first] = np.arange(len(wids))
            bits = np.zeros(len(steps) * words, np.uint64)
            for off, here in by_offset.items():
                own, rows = steps[here, 0], np.flatnonzero(here)
                j = np.minimum(np.searchsorted(own, s), len(own) - 1)
                w = t - off
                ok = (own[j] == s) & (w >= first) & (w < first + width)
                j, w = rows[j[ok]], w[ok]
                if table_of is None:
                    bit = np.minimum(np.searchsorted(wids, w), len(wids) - 1)
                    bit = np.where(wids[bit] == w, bit, -1)
                else:
                    bit = table_of[w - first]
                j, bit = j[bit >= 0], bit[bit >= 0]
                np.bitwise_or.at(bits, j * words + bit // 64, np.left_shift(np.uint64(1), (bit % 64).astype(np.uint64)))
            bits = bits.reshape(len(steps), words)
            step = max(1, _BATCH // (8 * words))
            for size in np.unique(sizes):
                same = np.flatnonzero(sizes == size)
                for a in range(0, len(same), step):
                    part = same[a : a + step]
                    both = bits[place[starts[part]]]
                    for n in range(1, size):
                        both &= bits[place[starts[part] + n]]
                    sup = np.bitwise_count(both).sum(axis=1, dtype=np.int64)
                    some = sup > 0
                    out.append((np.full(some.sum(), copy, np.int32), pids[listed[part[some]]], sup[some]))
        return done()

    return count
