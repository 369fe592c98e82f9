"""Surrogate tests: pattern counts against those of copies with jittered times."""

from __future__ import annotations

import math

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import mine, occurrences, sequence, windows
from ...session import written
from . import itemsets

#: Bins by which copies may move an event.
DITHERS = (2, 4, 8)


def jittered(seq: DataFrame, copies: int, dither: int, seed: int = 11) -> DataFrame:
    """(copy, sym, t): each event moved by up to `dither` bins either way, by a hash of copy, symbol and time."""
    rows = seq.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    move = F.pmod(F.xxhash64("copy", "sym", "t", F.lit(seed)), F.lit(2 * dither + 1)) - dither
    return rows.select("copy", "sym", (F.col("t") + move).alias("t")).distinct()


def test(seq: DataFrame, l: int, L: int, delta: int, *, min_support: int = 2, n_surrogates: int | None = None, dither: int = 4, k: int = 1000, seed: int = 11, row_limit: int | None = None) -> DataFrame:
    """(ev, gap, sup, p, freq): the exact patterns of size l; p = (1 + copies that reach the count) / (1 + copies). Copies: twice the number of symbols by default."""
    copies = n_surrogates or 2 * seq.select("sym").distinct().count()
    found = mine.top_patterns(seq, l, k, L, delta, 1, match="exact", theta0=min_support, theta_fixed=min_support, row_limit=row_limit).patterns
    found = found.withColumn("pid", F.xxhash64("ev", "gap"))
    chance = occurrences.exact(seq, found.select("pid", "ev", "gap"), copies, dither, seed).withColumnRenamed("sup", "other")
    reached = chance.join(found.select("pid", "sup"), "pid").groupBy("pid").agg(F.count_if(F.col("other") >= F.col("sup")).alias("n"))
    p = (1 + F.coalesce("n", F.lit(0))) / F.lit(1.0 + copies)
    return found.join(reached, "pid", "left").withColumn("p", p).select("ev", "gap", "sup", "p", (-F.col("p")).alias("freq"), "leverage", "text")


def window_itemsets(seq: DataFrame, L: int, min_support: float = 0.01) -> DataFrame:
    """(items, freq): frequent sets of symbol@offset over windows, items in the order of their texts; by FP-growth only where the windows' bits are too many for a task."""
    index = windows.postings(seq, L).select("wid", F.concat_ws("@", "sym", "off").alias("label"))
    labels, n = sequence.symbol_dictionary(index, "label"), index.select("wid").distinct().count()
    labels = written(labels.select(F.col("sym").cast("long").alias("item"), "label"), "items")
    n_items = labels.count()
    if n_items * n > itemsets.MOST_BITS:
        baskets = index.groupBy("wid").agg(F.collect_set("label").alias("items"))
        return FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=0.0).fit(baskets).freqItemsets.withColumn("items", F.array_sort("items"))
    wids = sequence.numbered(index.select("wid").distinct(), "wid", "basket").select("wid", "basket")
    return itemsets.frequent(index.join(wids, "wid").join(labels, "label").select("basket", "item"), labels, n_items, n, math.ceil(min_support * n))
