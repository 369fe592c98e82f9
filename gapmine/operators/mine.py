"""The tolerant miner: level by level, with a threshold that follows from a budget.

A pattern of size i is a set of windows. It grows by the window's events on the gap grid: the sum of a pattern's gaps so far and the event's grid
value give the new gap. Supports are counted on bit vectors (see counts), unless there are too many symbols for that, window lists are asked for, or matching
goes from event to event. Then a window list is rows (pid, wid) that are dealt by window, so a level costs one shuffle, that of its counts by
candidate code. A level is counted first; windows are then kept for the survivors only.

Candidate codes are numbers: parent * E * G + symbol * G + gap (E symbols, G gaps). A candidate's suffix must be a pattern of the size before: the
parent's own suffix, extended by the same symbol and gap, has the code parent_suffix * E * G + symbol * G + gap in that level, so only
that level's codes are broadcast, not the candidates."""

from __future__ import annotations

import threading
import time
from collections import defaultdict
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import freq as measures
from ..plans import budget
from ..session import written
from . import counts as vectors
from . import sequence, windows

MATCHES = ("cumulative", "disjoint", "exact", "per_gap")
#: Bytes up to which a level is broadcast, and what a pattern takes there at most, arrays and all.
BROADCAST_BYTES, PATTERN_BYTES = 128_000_000, 160
BROADCAST_ROWS = BROADCAST_BYTES // PATTERN_BYTES
#: Patterns of a budget up to which one task numbers them.
NUMBERED_AT_ONCE = 100_000


MOST_CODES = 2**63 - 1


@dataclass
class MineResult:
    """patterns: pid, ev, gap, span, sup, exp, leverage, lift, freq (the ranking measure). levels: the patterns kept at each size."""

    patterns: DataFrame
    stats: list[dict] = field(default_factory=list)
    levels: list[DataFrame] = field(default_factory=list)
    postings: list[DataFrame] = field(default_factory=list)


class Shared:
    """A sequence for several minings, which may run side by side: what doesn't depend on budget, threshold or k is made by the first that asks, and kept until close()."""

    def __init__(self, seq: DataFrame):
        self.seq, self.held = seq, []
        self._made, self._locks, self._guard = {}, defaultdict(threading.Lock), threading.Lock()

    def once(self, key: tuple, make: Callable):
        """What make() gives; key: everything it depends on, besides the sequence."""
        with self._guard:
            lock = self._locks[key]
        with lock:
            if key not in self._made:
                self._made[key] = make()
            return self._made[key]

    def kept(self, df: DataFrame) -> DataFrame:
        self.held.append(df.persist(StorageLevel.MEMORY_AND_DISK))
        return df

    def close(self) -> None:
        for df in self.held:
            df.unpersist()
        self.held, self._made = [], {}


def _small(df: DataFrame, rows: int) -> DataFrame:
    """df, broadcast while its known number of rows is below the bound; else Spark shuffles."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def candidates(patterns: DataFrame) -> DataFrame:
    """(ev, gap) of all extensions whose prefix and suffix are both patterns: an equi-join on array slices."""
    n = F.size("ev")
    left = patterns.select(F.col("ev").alias("p_ev"), F.col("gap").alias("p_gap"), F.slice("ev", 2, F.greatest(n - 1, F.lit(0))).alias("k_ev"), F.expr("slice(gap, 2, greatest(size(gap) - 1, 0))").alias("k_gap"))
    right = patterns.select(F.col("ev").alias("q_ev"), F.col("gap").alias("q_gap"), F.expr("slice(ev, 1, size(ev) - 1)").alias("k_ev"), F.expr("slice(gap, 1, size(gap) - 1)").alias("k_gap"))
    joined = left.join(right, ["k_ev", "k_gap"]).filter(~F.array_contains("p_ev", F.element_at("q_ev", -1)))
    return joined.select(F.concat("p_ev", F.slice("q_ev", -1, 1)).alias("ev"), F.concat("p_gap", F.slice("q_gap", -1, 1)).alias("gap"))


def top_patterns(
    seq: DataFrame,
    l: int,
    k: int,
    L: int,
    delta: int,
    I: int,
    *,
    M: int | None = None,
    freq="support",
    rank="leverage",
    theta0: float = 2,
    step: float = 1,
    theta_fixed: float | None = None,
    match: str = "cumulative",
    cap: str = "window",
    edge: str = "all",
    closed_span: bool = False,
    suffix_check: bool = True,
    distinct_events: bool = True,
    tie: str = "strict",
    charge_postings: bool = True,
    partitions: int | None = None,
    row_limit: int | None = None,
    keep: bool = False,
    shared: Shared | None = None,
) -> MineResult:
    """The k patterns of size l that rank first in a sequence (sym INT from 0, t BIGINT).

    L: span of a window, delta: largest gap, I: tolerance, all in bins. match: cumulative (offsets from the first event), per_gap (from the event
    before), disjoint (one grid value per event) or exact (I is then 1). M: patterns that may be kept over all; None: no bound.
    theta_fixed: this threshold at every size, the last one too, without a budget. theta0 and theta_fixed bound the measure `freq`, whichever it is. cap='literal' reads the offset delta in place of larger ones.
    tie='keep_best': where all survivors tie above the budget, the first m by code stay. row_limit: window rows of a level beyond which BudgetExceeded is raised.
    shared: of this seq, where other minings of it run too; seq itself, its facts and the supports of pairs are then made once for all of them.
    Ties in the ranking: larger support first, then the pattern's text."""
    if l < 2 or k < 1 or I < 1 or delta > L or match not in MATCHES or cap not in ("window", "literal") or tie not in ("strict", "keep_best"):
        raise ValueError("l >= 2, k >= 1, I >= 1, delta <= L and known options are needed")
    I = 1 if match == "exact" else I
    spark = seq.sparkSession
    n_parts = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    if shared is not None and shared.seq is not seq:
        raise ValueError("shared belongs to another sequence")
    common = shared or Shared(seq)
    events = seq.select(F.col("sym").cast("int").alias("sym"), F.col("t").cast("long").alias("t")).filter("sym is not null and t is not null").distinct()
    seq = common.once(("events",), lambda: common.kept(events))
    result = MineResult(_finished(spark, None, 1, rank, I), [])
    lo, hi, symbols, kinds, times, least_sym = common.once(("facts",), lambda: seq.agg(F.min("t"), F.max("t"), F.max("sym"), F.countDistinct("sym"), F.countDistinct("t"), F.min("sym")).first())
    if lo is None:
        if shared is None:
            common.close()
        return result
    T, E, G = hi - lo + 1, symbols + 1, delta // I + 1
    width = E * G
    if E > 2**31 // G:
        raise ValueError(f"{E} symbols with {G} gaps are too many for candidate codes; encode symbols densely")
    held: list[DataFrame] = []
    on_bits = match != "per_gap" and not keep and least_sym >= 0 and kinds * kinds * G <= vectors.MOST_PAIRS
    index = windows.postings(seq, L, edge, closed_span)
    first = windows.starts(seq, L, edge).select("wid", "sym")
    if not on_bits:
        index = index.repartition(n_parts, "wid").persist(StorageLevel.MEMORY_AND_DISK)
        first = first.repartition(n_parts, "wid").persist(StorageLevel.MEMORY_AND_DISK)
        held += [index, first]
    sup1 = common.once(("support",), lambda: written(measures.event_support(seq).select("sym", F.col("sup").cast("long").alias("sup")), "event-support"))
    # what the index takes is charged to a budget only
    w = common.once(("cardinality", L, edge, closed_span), lambda: windows.cardinality(index)) if M is not None else 0
    literal = delta if cap == "literal" else None
    units = (windows.reach(L, closed_span) - 1) // I + 1
    gridded = (L, delta, I, match, cap, edge, closed_span, distinct_events)
    if on_bits:

        def cut() -> vectors.Blocks:
            found = vectors.Blocks(seq, vectors.grid_of(L, delta, I, G, match, cap == "literal", closed_span, distinct_events, units), lo, hi, kinds, times, hi - L + 1 if edge == "complete" else None)
            if shared is not None:
                common.kept(found.rows)
            return found

        blocks = common.once(("blocks", *gridded), cut)
        on_grid = near = None
    elif match == "per_gap":
        on_grid = near = index.select("wid", "sym", "off")
    else:
        on_grid = windows.grid(index, I, match, literal_delta=literal, most=units).select("wid", "sym", "g")
        near = windows.grid(index, I, match, off_cap=delta if literal is None else None, literal_delta=literal, most=units).select("wid", "sym", "g")
        if l > 2:
            on_grid = on_grid.persist(StorageLevel.MEMORY_AND_DISK)
            held.append(on_grid)
    posts = first.select("wid", F.col("sym").cast("long").alias("pid"), F.lit(0).cast("long").alias("span"), F.col("sym").alias("head"), F.col("sym").alias("last"), F.lit(0).cast("long").alias("tail"), F.lit(0).cast("long").alias("at"))
    known = sup1.select(F.col("sym").cast("long").alias("pid"), F.array("sym").alias("ev"), F.array().cast("array<bigint>").alias("gap"), F.lit(0).cast("long").alias("span"), F.col("sym").alias("head"), (F.col("sup") / F.lit(float(T))).alias("share"), F.lit(0).cast("long").alias("tail"), F.col("sym").cast("long").alias("code"))
    sizes = [kinds]
    old_posts: DataFrame | None = None

    def grown(posts: DataFrame, i: int, known_good: bool = False) -> DataFrame:
        """(wid, code, ...) of everything that the windows of a level grow into. known_good: a join with the survivors follows, which makes the checks of suffix and events unnecessary."""
        side = near if i == 2 else on_grid
        joined = posts.join(side.hint("shuffle_hash"), "wid")
        if match == "per_gap":
            d = F.col("off") - F.col("at")
            low = F.floor(d / F.lit(I)).cast("long")
            joined = joined.filter((d >= 0) & (d <= delta)).withColumn("gi", F.explode(F.array(low, low + 1)))
        else:
            joined = joined.withColumn("gi", F.col("g") - F.col("span"))
        keepers = (F.col("gi") >= 0) & (F.col("gi") < G) & ((F.col("span") + F.col("gi")) * I <= L)
        if distinct_events:
            keepers = keepers & (F.col("sym") != F.col("head")) & (F.col("sym") != F.col("last"))
        else:
            keepers = keepers & ((F.col("sym") != F.col("last")) | (F.col("gi") > 0))
        step_code = F.col("sym") * F.lit(G) + F.col("gi")
        joined = joined.filter(keepers).withColumn("code", F.col("pid") * F.lit(width) + step_code)
        if known_good:
            pass
        elif i > 2 and suffix_check:
            codes = _small(known.select(F.col("code").alias("suffix_code")), sizes[-1])
            joined = joined.withColumn("suffix_code", F.col("tail") * F.lit(width) + step_code).join(codes, "suffix_code", "left_semi")
        elif i > 3 and distinct_events:
            joined = joined.join(_small(known.select("pid", "ev"), sizes[-1]), "pid").filter(~F.array_contains("ev", F.col("sym")))
        if match == "per_gap":
            return joined.select("wid", "code", F.col("off").alias("at")).distinct()
        return joined.select("wid", "code")

    def described(counts: DataFrame) -> DataFrame:
        """Counts by code as patterns of the new size."""
        parts = counts.withColumn("pid", F.expr(f"code div {width}L")).withColumn("sym", F.expr(f"code % {width}L div {G}L").cast("int")).withColumn("gi", F.expr(f"code % {G}L"))
        parents = known.select("pid", "ev", "gap", "span", "head", "share", "tail")
        rows = parts.join(_small(parents, sizes[-1]), "pid").join(F.broadcast(sup1.select("sym", F.col("sup").alias("event_sup"))) if E <= BROADCAST_ROWS else sup1.select("sym", F.col("sup").alias("event_sup")), "sym")
        return rows.select("code", "sup", "pid", "sym", "gi", F.concat("ev", F.array("sym")).alias("ev"), F.concat("gap", F.array(F.col("gi") * I)).alias("gap"), (F.col("span") + F.col("gi")).alias("span"), "head", (F.col("share") * (F.col("event_sup") / F.lit(float(T)))).alias("share"), (F.col("tail") * F.lit(width) + F.col("sym") * F.lit(G) + F.col("gi")).alias("suffix_code"))

    measure = measures.resolve(freq)
    named = isinstance(freq, str) and isinstance(rank, str) and freq in vectors.MEASURES and rank in vectors.MEASURES
    for i in range(2, l + 1):
        began = time.time()
        least = theta0 if theta_fixed is None else theta_fixed
        rows = None if on_bits else grown(posts, i)
        best = vectors.Best(k, rank, freq, float(least), T) if i == l and on_bits and named and blocks.count == 1 else None
        floor = least if i == l else min(theta0, least)
        # pairs don't depend on what a budget keeps
        in_common = shared is not None and on_bits and i == 2 and i < l

        def counted() -> tuple[DataFrame, int, int]:
            """(the level's supports by code, how many candidates and how many windows they have)."""
            if on_bits:
                suffixes = known.select(F.expr(f"code div {width}L").alias("tail"), F.expr(f"code % {width}L").alias("step")) if i > 2 and suffix_check else None
                tried = sizes[-1] * (sizes[-1] / max(1, sizes[-2]) if suffixes is not None else kinds * G)
                counts = blocks.supports(known.select("pid", "tail", "ev", "gap", "share"), suffixes, i, tried, width, floor if freq == "support" else 1, best)
            elif match == "per_gap":
                counts = rows.select("wid", "code").distinct().groupBy("code").agg(F.count("*").alias("sup"))
            else:
                counts = rows.groupBy("code").agg(F.count("*").alias("sup"))
            counts = counts.filter(F.col("sup") >= floor) if freq == "support" and best is None else counts
            counts = common.kept(counts) if in_common else counts.persist(StorageLevel.MEMORY_AND_DISK)
            sums = [F.count("*"), F.coalesce(F.sum("sup"), F.lit(0))] if best is None else [F.coalesce(F.sum(F.when(F.col("code") == c, F.col("sup"))), F.lit(0)) for c in (vectors.SEEN, vectors.WINDOWS)]
            return counts, *counts.agg(*sums).first()

        counts, seen, total = common.once(("pairs", *gridded, floor if freq == "support" else None), counted) if in_common else counted()
        if row_limit is not None and total > row_limit:
            raise budget.BudgetExceeded(f"{total} window rows at size {i}")
        if i == l:
            whole = described(counts if best is None else counts.filter("code >= 0"))
            if freq != "support":
                whole = whole.filter(measure(F.col("sup"), F.col("share") * F.lit(float(T))) >= least)
            if best is None and seen > 10 * k:
                # numbers first: events, gaps and texts are made for those that reach the k-th value
                ranked = whole.select("code", "sup", measures.resolve(rank)(F.col("sup"), F.col("share") * F.lit(float(T))).alias("value"))
                cut = ranked.orderBy(F.desc("value")).limit(k).agg(F.min("value")).first()[0]
                whole = described(ranked.filter(F.col("value") >= F.lit(cut)).select("code", "sup")) if cut is not None else whole
            result.patterns = written(_finished(spark, whole, T, rank, I).orderBy(F.desc("freq"), F.desc("sup"), "text").limit(k), "patterns")
            result.stats.append({"level": i, "budget": k, "theta": float(least), "candidates": seen, "kept": result.patterns.count(), "posting_rows": total, "seconds": time.time() - began})
            held.append(counts)
            break
        m = None if theta_fixed is not None else budget.level_budget(i, l, k, M, w, sizes[-1], charge_postings)
        valued = counts.withColumn("freq", F.col("sup").cast("double")) if freq == "support" else described(counts).withColumn("freq", measure(F.col("sup"), F.col("share") * F.lit(float(T)))).select("code", "sup", "freq")
        theta = float(theta_fixed) if theta_fixed is not None else float(budget.adaptive_threshold(valued, "freq", m, theta0, step))
        left = valued.filter(F.col("freq") >= theta)
        if tie == "keep_best" and m is not None and seen > m and left.isEmpty():
            left = valued.orderBy(F.desc("freq"), "code").limit(m)
        kept = described(left.select("code", "sup"))
        if suffix_check and i > 2:
            kept = kept.join(_small(known.select(F.col("code").alias("suffix_code"), F.col("pid").alias("suffix_pid")), sizes[-1]), "suffix_code")
        else:
            kept = kept.withColumn("suffix_pid", F.col("sym").cast("long"))
        kept = kept.select("code", "ev", "gap", "span", "head", F.col("sym").alias("last"), "share", F.col("suffix_pid").alias("tail"), "sup")
        # a small budget bounds what one task would number, which saves the passes of numbering over many
        kept = kept.withColumn("pid", F.row_number().over(Window.orderBy("code")).cast("long") - 1) if m is not None and m <= NUMBERED_AT_ONCE else sequence.numbered(kept, "code", "pid")
        kept = written(kept, f"level-{i}")
        n, met = kept.agg(F.count("*"), F.coalesce(F.sum("sup"), F.lit(0))).first()
        if n > MOST_CODES // width:
            raise budget.BudgetExceeded(f"{n} patterns of size {i} with {width} extensions each have no 64-bit codes; a budget or a higher threshold is needed")
        sizes.append(n)
        if on_bits:
            if not in_common:
                counts.unpersist()
            known = kept
            result.levels.append(kept.select("pid", "ev", "gap", F.col("span") * I, "sup").toDF("pid", "ev", "gap", "span", "sup"))
            result.stats.append({"level": i, "budget": m, "theta": theta, "candidates": seen, "kept": n, "posting_rows": met, "seconds": time.time() - began})
            if n == 0:
                break
            continue
        names = kept.select("code", "pid", "span", "head", "last", "tail")
        grow = grown(posts, i, known_good=True)
        new_posts = grow.join(_small(names, n), "code").select("wid", "pid", "span", "head", "last", "tail", "at" if match == "per_gap" else F.lit(0).cast("long").alias("at"))
        new_posts = new_posts.persist(StorageLevel.MEMORY_AND_DISK)
        seen_rows = new_posts.count()
        if old_posts is not None and not keep:
            old_posts.unpersist()
        counts.unpersist()
        old_posts = posts = new_posts
        known = kept
        result.levels.append(kept.select("pid", "ev", "gap", F.col("span") * I, "sup").toDF("pid", "ev", "gap", "span", "sup"))
        if keep:
            result.postings.append(new_posts.select("pid", "wid").distinct())
        result.stats.append({"level": i, "budget": m, "theta": theta, "candidates": seen, "kept": n, "posting_rows": seen_rows, "seconds": time.time() - began})
        if n == 0:
            break
    if not keep:
        for df in [*held, *([old_posts] if old_posts is not None else [])]:
            df.unpersist()
        if shared is None:
            common.close()
    return result


def pattern_text(ev, gap):
    return F.concat(F.array_join(F.transform(ev, lambda x: x.cast("string")), ","), F.lit("|"), F.array_join(F.transform(gap, lambda x: x.cast("string")), ","))


def _finished(spark, described: DataFrame | None, T: int, rank, I: int) -> DataFrame:
    if described is None:
        return spark.createDataFrame([], "ev array<int>, gap array<bigint>, span bigint, sup bigint, exp double, leverage double, lift double, freq double, text string")
    exp = F.col("share") * F.lit(float(T))
    rows = described.select("ev", "gap", (F.col("span") * I).alias("span"), F.col("sup").cast("long").alias("sup"), exp.alias("exp"))
    rows = rows.withColumn("leverage", measures.leverage(F.col("sup"), F.col("exp"))).withColumn("lift", measures.lift(F.col("sup"), F.col("exp")))
    return rows.withColumn("freq", measures.resolve(rank)(F.col("sup"), F.col("exp"))).withColumn("text", pattern_text(F.col("ev"), F.col("gap")))
