"""Windows of a sequence: which events lie at which offset behind each event time.

A window starts at each time with an event and covers the next L bins. Windows are held as rows (seg, wid, sym, off), dealt by
segments of time: an event is copied to its own segment and to the one before, so each segment holds its windows whole, and
joins by window stay within a segment."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGES = ("all", "complete")


def reach(L: int, closed_span: bool = False) -> int:
    """Largest offset inside a window, plus one."""
    return L + 1 if closed_span else L


def segment(t, width: int):
    return F.floor(t / F.lit(width)).cast("long")


def starts(seq: DataFrame, L: int, edge: str = "all") -> DataFrame:
    """(seg, wid, sym): the symbols at the start of each window. edge='complete' keeps windows that end within the sequence."""
    if edge not in EDGES:
        raise ValueError(f"edge: one of {EDGES}")
    rows = seq.filter("sym is not null and t is not null").select(segment(F.col("t"), L).alias("seg"), F.col("t").alias("wid"), "sym").distinct()
    if edge == "complete":
        end = seq.agg((F.max("t") - L + 1).alias("last"))
        rows = rows.crossJoin(F.broadcast(end)).filter("wid <= last").drop("last")
    return rows


def postings(seq: DataFrame, L: int, edge: str = "all", closed_span: bool = False) -> DataFrame:
    """(seg, wid, sym, off): the inverted index in long form, an equi-join by segment with a range condition."""
    width = reach(L, closed_span)
    wids = starts(seq, L, edge).select(segment(F.col("wid"), width).alias("seg"), "wid").distinct()
    events = seq.filter("sym is not null and t is not null").select("sym", "t").distinct()
    own = segment(F.col("t"), width)
    copies = events.select("sym", "t", F.explode(F.array(own, own - 1)).alias("seg"))
    joined = wids.join(copies, "seg").filter((F.col("t") >= F.col("wid")) & (F.col("t") < F.col("wid") + width))
    return joined.select("seg", "wid", "sym", (F.col("t") - F.col("wid")).alias("off"))


def content(seq: DataFrame, wid: int, L: int) -> DataFrame:
    """(wid, events): one window as a sorted array of (off, sym)."""
    inside = seq.filter((F.col("t") >= wid) & (F.col("t") < wid + L)).select((F.col("t") - wid).alias("off"), "sym").distinct()
    return inside.agg(F.lit(wid).cast("long").alias("wid"), F.sort_array(F.collect_list(F.struct("off", "sym"))).alias("events"))


def cardinality(index: DataFrame) -> int:
    """Number of distinct (symbol, offset) pairs."""
    return index.select("sym", "off").distinct().count()


def grid(index: DataFrame, I: int, match: str, *, off_cap: int | None = None, literal_delta: int | None = None, most: int | None = None) -> DataFrame:
    """(seg, wid, sym, g): where a window's events lie on the gap grid.

    An offset o meets the relaxed gaps g*I with g*I - I <= o < g*I + I, that is floor(o/I) and the one above; disjoint matching keeps
    the first, exact matching takes o itself. One row per event and grid value, so later joins need no de-duplication.
    off_cap leaves out larger offsets. literal_delta: offsets above it are out and the offset equal to it also stands for all grid
    values up to `most` whose interval lies beyond it."""
    cap = off_cap if literal_delta is None else literal_delta
    rows = index if cap is None else index.filter(F.col("off") <= cap)
    if match == "exact":
        return rows.select("seg", "wid", "sym", F.col("off").alias("g"))
    low = F.floor(F.col("off") / F.lit(I)).cast("long")
    if match == "disjoint":
        return rows.select("seg", "wid", "sym", low.alias("g")).distinct()
    values = F.array(low, low + 1)
    if literal_delta is not None and most is not None:
        values = F.when(F.col("off") == literal_delta, F.sequence(low, F.greatest(low + 1, F.lit(int(most))))).otherwise(values)
    return rows.select("seg", "wid", "sym", F.explode(values).alias("g")).distinct()
