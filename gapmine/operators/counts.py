"""Supports of a level's candidates on bit vectors, without a row per window and pattern.

Time is cut into blocks of windows; an event is copied to each block whose windows reach it. A task has one block and a part of the level: it
sets one bit vector per symbol and grid value, and-s those of a pattern and counts the bits it shares with each extension. What is shuffled are the
events once per part and level, the patterns once per block, and one count per candidate and block. At the last size, where one block has all
windows, a task knows its candidates' whole supports and sends only those that can be among the k first."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import windows

#: Symbol pairs times gaps that are tried without asking which of them occur; beyond, the miner joins rows.
MOST_PAIRS = 2**24
#: Windows of a block at most, bytes of its bit vectors, candidates of a task at most, and words to count that are worth a task.
BLOCK_WINDOWS, BLOCK_BYTES, PART_CANDIDATES, PART_WORDS = 2**18, 64_000_000, 4_000_000, 20_000_000

_SCHEMA = "code long, sup long"
_EVENTS, _PATTERN, _STEP = 0, 1, 2
#: Codes under which a task that sends the best only reports how many candidates it met and how many windows they have.
SEEN, WINDOWS = -1, -2
#: The named measures of functions/freq on arrays.
MEASURES = {
    "support": lambda sup, exp: sup.astype(float),
    "leverage": lambda sup, exp: sup - exp,
    "lift": lambda sup, exp: np.divide(sup, exp, out=np.full(len(sup), -np.inf), where=exp != 0),
}


@dataclass(frozen=True)
class Grid:
    """What a window's offsets stand for: near, far: grid value -> offsets that meet it, for a pattern's second event and for later ones."""

    near: dict[int, tuple[int, ...]]
    far: dict[int, tuple[int, ...]]
    reach: int
    L: int
    I: int
    G: int
    distinct_events: bool


def grid_of(L: int, delta: int, I: int, G: int, match: str, literal: bool, closed_span: bool, distinct_events: bool, most: int) -> Grid:
    """The grid of windows.grid() as offsets by value."""
    reach = windows.reach(L, closed_span)

    def met(cap: int | None) -> dict[int, tuple[int, ...]]:
        found: dict[int, list[int]] = {}
        for off in range(reach if cap is None else min(reach, cap + 1)):
            low = off // I
            values = [off] if match == "exact" else [low] if match == "disjoint" else [low, low + 1]
            if match == "cumulative" and literal and off == delta:
                values = range(low, max(low + 1, most) + 1)
            for g in values:
                if g * I <= L:
                    found.setdefault(g, []).append(off)
        return {g: tuple(offs) for g, offs in found.items()}

    return Grid(met(delta), met(delta if literal else None), reach, L, I, G, distinct_events)


@dataclass(frozen=True)
class Best:
    """The last size's wish: the k that rank first of those whose measure `freq` reaches `least`; T: bins of the sequence."""

    k: int
    rank: str
    freq: str
    least: float
    T: int


class _Top:
    """The best rows of a task so far, ties with the last of them included."""

    def __init__(self, k: int):
        self.k, self.cut, self.room = k, -np.inf, max(2 * k, 100_000)
        self.rows, self.size = [], 0

    def add(self, codes: np.ndarray, sups: np.ndarray, values: np.ndarray) -> None:
        good = values >= self.cut
        self.rows.append((codes[good], sups[good], values[good]))
        self.size += len(self.rows[-1][0])
        if self.size > self.room:
            self.pruned()
            self.room = max(self.room, 2 * self.size)

    def pruned(self) -> tuple[np.ndarray, np.ndarray]:
        codes, sups, values = (np.concatenate(x) for x in zip(*self.rows)) if self.rows else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        if len(values) > self.k:
            self.cut = np.partition(values, len(values) - self.k)[len(values) - self.k]
            good = values >= self.cut
            codes, sups, values = codes[good], sups[good], values[good]
        self.rows, self.size = [(codes, sups, values)], len(codes)
        return codes, sups


class Blocks:
    """A sequence in blocks of windows, and the supports of what a level's patterns grow into."""

    def __init__(self, seq: DataFrame, grid: Grid, lo: int, hi: int, symbols: int, times: int, last_wid: int | None):
        # symbols, times: how many distinct ones there are; last_wid: the last window, if not all of them count
        self.spark, self.grid, self.lo, self.last = seq.sparkSession, grid, lo, last_wid
        vectors = max(1, symbols * (len(grid.far) + len(grid.near) + 1))
        most = max(64, min(BLOCK_WINDOWS, BLOCK_BYTES * 8 // vectors))
        self.width = max(grid.reach, math.ceil(most * (hi - lo + 1) / max(1, times)))
        self.count = (hi - lo) // self.width + 1
        self.words = math.ceil(min(most, times) / 64)
        at = F.col("t") - F.lit(lo)
        of = lambda t: F.greatest(F.floor(t / F.lit(self.width)).cast("long"), F.lit(0).cast("long"))
        copies = seq.select("sym", "t", F.explode(F.sequence(of(at - (grid.reach - 1)), of(at))).alias("block"))
        # in order, only because that packs better on the way to each part
        self.rows = copies.repartition("block").sortWithinPartitions("block", "sym", "t").groupBy("block").agg(F.collect_list("sym").alias("ev"), F.collect_list("t").alias("at"))

    def supports(self, patterns: DataFrame, steps: DataFrame | None, size: int, candidates: float, code_width: int, least: float, best: Best | None = None) -> DataFrame:
        """(code, sup) of the extensions of patterns (pid, tail, ev, gap, share) to `size` events. steps: (tail, step), the only extensions to try for a pattern of that
        tail; absent: all. candidates: about how many there are. Supports below `least` may be left out. best: only what can be among these, for one block; rows
        of the codes SEEN and WINDOWS then say what there was in all."""
        slots = self.spark.sparkContext.defaultParallelism
        busy = math.ceil(candidates * self.words / PART_WORDS)
        parts = max(1, min(math.ceil(4 * slots / self.count), busy), math.ceil(candidates / PART_CANDIDATES))
        key = F.pmod(F.col("pid" if steps is None else "tail"), F.lit(parts)).cast("long").alias("part")
        numbers = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
        every = numbers(self.count).alias("block")
        none = (F.lit(None).cast("array<int>").alias("ev"), F.lit(None).cast("array<bigint>").alias("at"))
        wide = ("block", "part", "kind", "a", "b", "ev", "at", "share")
        no_share = F.lit(None).cast("double").alias("share")
        events = self.rows.select("block", numbers(parts).alias("part"), F.lit(_EVENTS).alias("kind"), F.lit(0).cast("long").alias("a"), F.lit(0).cast("long").alias("b"), "ev", "at", no_share)
        listed = patterns.select(every, key, F.lit(_PATTERN).alias("kind"), F.col("pid").alias("a"), F.col("tail").alias("b"), "ev", F.col("gap").alias("at"), "share")
        rows = events.select(*wide).unionByName(listed.select(*wide))
        if steps is not None:
            rows = rows.unionByName(steps.select(every, key, F.lit(_STEP).alias("kind"), F.col("tail").alias("a"), F.col("step").alias("b"), *none, no_share).select(*wide))
        floor = least if self.count == 1 else 1
        count = _counter(self.grid, self.lo, self.width, self.last, size, steps is not None, code_width, floor, best)
        # a given number of partitions, since adaptive execution would put these small inputs of long tasks into one
        found = rows.repartition(min(self.count * parts, 4096), "block", "part").groupBy("block", "part").applyInArrow(count, _SCHEMA)
        return found if self.count == 1 else found.groupBy("code").agg(F.sum("sup").alias("sup"))


def _lists(column: pa.ChunkedArray) -> list[np.ndarray]:
    lists = column.combine_chunks()
    lists = lists.combine_chunks() if isinstance(lists, pa.ChunkedArray) else lists
    ends = np.cumsum(np.concatenate([[0], lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)])).astype(np.int64)
    flat = lists.flatten().to_numpy(zero_copy_only=False)
    return [flat[a:b] for a, b in zip(ends[:-1], ends[1:])]


class _Vectors:
    """Bit vectors of a block: one row per symbol and column; a column is the start of a window, or the offsets of a grid value."""

    def __init__(self, syms: np.ndarray, times: np.ndarray, grid: Grid, lo: int, hi: int):
        at = np.unique(times[(times >= lo) & (times <= hi)])
        self.size = len(at)
        columns = {(0,): 0}
        self.near = np.full(grid.L // grid.I + 2, -1, np.int64)
        self.far = self.near.copy()
        for cols, met in ((self.near, grid.near), (self.far, grid.far)):
            for g, offs in met.items():
                cols[g] = columns.setdefault(offs, len(columns))
        self.columns = len(columns)
        words = -(-self.size // 64)
        order = np.argsort(syms, kind="stable")
        self.syms, first = np.unique(syms[order], return_index=True)
        self.bits = np.zeros((len(self.syms) * self.columns, words), np.uint64)
        if not self.size:
            return
        base, span = at[0], at[-1] - at[0] + 1
        places = None
        if span <= 64 * BLOCK_WINDOWS:
            places = np.full(span, -1, np.int64)
            places[at - base] = np.arange(self.size)
        offsets = sorted({off for offs in columns for off in offs})
        for s, (a, b) in enumerate(zip(first, [*first[1:], len(order)])):
            own, hit = times[order[a:b]], {}
            for off in offsets:
                starts = own - off
                starts = starts[(starts >= base) & (starts < base + span)]
                if places is None:
                    j = np.searchsorted(at, starts)
                    hit[off] = j[at[np.minimum(j, self.size - 1)] == starts]
                else:
                    j = places[starts - base]
                    hit[off] = j[j >= 0]
            for offs, c in columns.items():
                held = np.zeros(words * 64, bool)
                for off in offs:
                    held[hit[off]] = True
                self.bits[s * self.columns + c] = np.packbits(held, bitorder="little").view(np.uint64)


def _counter(grid: Grid, lo: int, width: int, last: int | None, size: int, stepped: bool, code_width: int, least: float, best: Best | None):
    def count(key, table):
        block = key[0].as_py()
        kind = table["kind"].to_numpy()
        a, b, ev, at = table["a"].to_numpy(), table["b"].to_numpy(), _lists(table["ev"]), _lists(table["at"])
        codes, sups = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        top, seen, met = _Top(best.k) if best else None, 0, 0

        def done() -> pa.Table:
            if top:
                code, sup = top.pruned()
                return pa.table({"code": np.append(code, [SEEN, WINDOWS]), "sup": np.append(sup, [seen, met])})
            return pa.table({"code": np.concatenate(codes), "sup": np.concatenate(sups)})

        events, listed = np.flatnonzero(kind == _EVENTS), np.flatnonzero(kind == _PATTERN)
        if not len(events) or not len(listed):
            return done()
        end = lo + (block + 1) * width - 1
        vectors = _Vectors(ev[events[0]].astype(np.int64), at[events[0]].astype(np.int64), grid, lo + block * width, end if last is None else min(end, last))
        if not vectors.size:
            return done()
        bits, known, K, G, I = vectors.bits, vectors.syms, vectors.columns, grid.G, grid.I
        side = vectors.near if size == 2 else vectors.far
        row_of = {int(s): i for i, s in enumerate(known)}
        if stepped:
            step_rows = np.flatnonzero(kind == _STEP)
            step_rows = step_rows[np.argsort(a[step_rows], kind="stable")]
            step_tail, step_code = a[step_rows], b[step_rows]
            step_sym, step_gap = step_code // G, step_code % G
            place = np.searchsorted(known, step_sym)
            there = known[np.minimum(place, len(known) - 1)] == step_sym
            step_tail, step_sym, step_gap, place = step_tail[there], step_sym[there], step_gap[there], place[there]
        else:
            place, step_gap = np.repeat(np.arange(len(known)), G), np.tile(np.arange(G), len(known))
            step_sym = known[place]
        if top:
            share = table["share"].to_numpy(zero_copy_only=False)
            rate = np.bincount(np.searchsorted(known, ev[events[0]]), minlength=len(known)) / float(best.T)
        for p in listed:
            e, g = ev[p], np.concatenate([[0], np.cumsum(at[p]) // I]).astype(np.int64)
            rows = [row_of.get(int(s), -1) for s in e]
            if min(rows) < 0:
                continue
            own = bits[rows[0] * K]
            for j in range(1, len(e)):
                column = (vectors.near if j == 1 else vectors.far)[g[j]]
                own = own & bits[rows[j] * K + column] if column >= 0 else np.zeros_like(own)
            used = np.flatnonzero(own)
            if not len(used):
                continue
            part = slice(*np.searchsorted(step_tail, [b[p], b[p] + 1])) if stepped else slice(None)
            sym, gap, here = step_sym[part], step_gap[part], place[part]
            to = g[-1] + gap
            fits = (to * I <= grid.L) & (~np.isin(sym, e) if grid.distinct_events else (sym != e[-1]) | (gap > 0))
            fits[fits] = side[to[fits]] >= 0
            sym, gap, here = sym[fits], gap[fits], here[fits]
            wanted = here * K + side[to[fits]]
            both = bits[np.ix_(wanted, used)] & own[used] if 2 * len(used) < len(own) else bits[wanted] & own
            sup = np.bitwise_count(both).sum(axis=1, dtype=np.int64)
            good = sup >= least
            code, sup = a[p] * code_width + sym[good] * G + gap[good], sup[good]
            if not top:
                codes.append(code)
                sups.append(sup)
                continue
            seen, met = seen + len(sup), met + int(sup.sum())
            exp = share[p] * rate[here[good]] * float(best.T)
            reached = MEASURES[best.freq](sup, exp) >= best.least
            top.add(code[reached], sup[reached], MEASURES[best.rank](sup, exp)[reached])
        return done()

    return count
