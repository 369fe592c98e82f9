"""From raw rows to a binned event sequence (sym INT, t BIGINT), one row per event and bin.

Rows whose symbol or time is null are no events and are left out."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import written

#: monotonically_increasing_id has the row's place in its partition in so many bits, the partition above.
_PLACE_BITS = 33

MINUTE, HOUR, DAY = 60_000_000, 3_600_000_000, 86_400_000_000


def micros(ts: Column) -> Column:
    """Microseconds since the epoch of a timestamp with or without zone (sessions run in UTC)."""
    return F.unix_micros(ts.cast("timestamp"))


def bin_of(ts: Column, width_us: int) -> Column:
    """Index of the bin of a timestamp, counted from the epoch; integer arithmetic throughout."""
    return F.floor((micros(ts) - F.pmod(micros(ts), F.lit(width_us))) / F.lit(width_us)).cast("long")


def discretize(df: DataFrame, sym: str, ts: str, width_us: int, origin: str | int = "min") -> DataFrame:
    """(sym, t): t counts bins from the first one (origin='min'), from the epoch (0), or from a given bin."""
    rows = df.filter(F.col(sym).isNotNull() & F.col(ts).isNotNull()).select(F.col(sym).alias("sym"), bin_of(F.col(ts), width_us).alias("t")).distinct()
    if origin == "min":
        first = rows.agg(F.min("t").alias("t0"))
        return rows.crossJoin(F.broadcast(first)).select("sym", (F.col("t") - F.col("t0")).alias("t"))
    return rows.select("sym", (F.col("t") - F.lit(int(origin))).alias("t"))


def placed(df: DataFrame, order: str) -> tuple[DataFrame, Column]:
    """(df stored with a column `place`, its part): rows are sorted by `order` over all parts, and place has the part and the row's number in it."""
    rows = df.repartitionByRange(order).sortWithinPartitions(order).withColumn("place", F.monotonically_increasing_id())
    return written(rows, "placed"), F.shiftright("place", _PLACE_BITS)


def starts_of(parts: DataFrame) -> DataFrame:
    """(part, n) -> (part, start): what all parts before hold. One row per part reaches the driver."""
    starts, total = [], 0
    for part, n in sorted(parts.collect()):
        starts.append((part, total))
        total += n
    return F.broadcast(parts.sparkSession.createDataFrame(starts, "part long, start long"))


def numbered(df: DataFrame, order: str, name: str) -> DataFrame:
    """df with numbers from 0, without gaps, in the order of a column; no task sees more than its part."""
    rows, part = placed(df, order)
    starts = starts_of(rows.groupBy(part.alias("part")).count())
    at = F.col("start") + F.col("place").bitwiseAND(F.lit(2**_PLACE_BITS - 1))
    return rows.withColumn("part", part).join(starts, "part").withColumn(name, at).drop("part", "start", "place")


def symbol_dictionary(df: DataFrame, col: str) -> DataFrame:
    """(sym INT, label): numbers in the order of the labels."""
    labels = df.filter(F.col(col).isNotNull()).select(F.col(col).alias("label")).distinct()
    return numbered(labels, "label", "sym").select(F.col("sym").cast("int").alias("sym"), "label")


def encode(df: DataFrame, col: str) -> tuple[DataFrame, DataFrame]:
    """(df with a column sym, dictionary). Rows without a label go; a column sym that df has is replaced, all others stay."""
    words = symbol_dictionary(df, col)
    key = "symbol_label"
    while key in df.columns:
        key += "_"
    kept = df if col == "sym" else df.drop("sym")
    out = kept.join(words.select(F.col("sym").alias(f"{key}_number"), F.col("label").alias(key)), F.col(col) == F.col(key))
    return out.withColumn("sym", F.col(f"{key}_number")).drop(key, f"{key}_number"), words


def top_symbols(seq: DataFrame, n: int, sym: str = "sym") -> DataFrame:
    """Rows of the n most frequent symbols; ties go to the smaller symbol."""
    best = seq.groupBy(sym).count().orderBy(F.desc("count"), sym).limit(n).select(sym)
    return seq.join(best, sym, "left_semi")


def top_entities(df: DataFrame, key: str, measure: Column, n: int) -> DataFrame:
    """Rows of the n keys with the largest mean measure."""
    best = df.groupBy(key).agg(F.avg(measure).alias("m")).orderBy(F.desc("m"), key).limit(n).select(key)
    return df.join(best, key, "left_semi")


def threshold_events(df: DataFrame, key: str, ts: str, width_us: int, total: Column, least: float) -> DataFrame:
    """(sym, t) of the bins in which the aggregated measure of a key reaches `least`."""
    binned = df.groupBy(F.col(key).alias("sym"), bin_of(F.col(ts), width_us).alias("t")).agg(total.alias("m"))
    return binned.filter(F.col("m") >= least).select("sym", "t")


def rolling_sum(binned: DataFrame, key: str, t: str, value: str, span: int) -> DataFrame:
    """binned with the sum of `value` over the last `span` bins of the key."""
    return binned.withColumn("rolled", F.sum(value).over(Window.partitionBy(key).orderBy(t).rangeBetween(-(span - 1), 0)))


def return_events(prices: DataFrame, key: str, day: str, price: str, least: float) -> DataFrame:
    """(sym, t, ret) of the days on which a price moved by more than `least` against the key's last one, either way."""
    before = F.lag(price).over(Window.partitionBy(key).orderBy(day))
    moved = prices.withColumn("ret", F.when(before != 0, (F.col(price) - before) / before))
    return moved.filter(F.abs("ret") > least).select(F.col(key).alias("sym"), F.col(day).alias("t"), "ret")


def period(df: DataFrame, ts: str, start: str, end: str) -> DataFrame:
    """Rows with start <= ts < end; a plain comparison, so that it reaches the scan."""
    return df.filter((F.col(ts) >= F.lit(start).cast(df.schema[ts].dataType)) & (F.col(ts) < F.lit(end).cast(df.schema[ts].dataType)))


def busiest_period(df: DataFrame, ts: str, unit: str = "day") -> DataFrame:
    """Rows of the period with the most rows; ties go to the earlier one."""
    best = df.groupBy(F.date_trunc(unit, F.col(ts)).alias("p")).count().agg(F.max_by("p", F.struct("count", -F.unix_micros(F.col("p").cast("timestamp")))).alias("p"))
    return df.join(F.broadcast(best), F.date_trunc(unit, df[ts]) == best["p"]).drop("p")


def span(seq: DataFrame) -> int:
    """Bins from the first event to the last, both included; 0 for an empty sequence."""
    lo, hi = seq.agg(F.min("t"), F.max("t")).first()
    return 0 if lo is None else hi - lo + 1


def apart(seq: DataFrame, grp: str, window: int) -> DataFrame:
    """Several sequences as one: each group's times are moved so that no window reaches into another group."""
    ends, part = placed(seq.filter(F.col(grp).isNotNull()).groupBy(grp).agg(F.min("t").alias("lo"), F.max("t").alias("hi")), grp)
    room = F.col("hi") - F.col("lo") + 1 + window
    starts = starts_of(ends.groupBy(part.alias("part")).agg(F.sum(room)))
    own = Window.partitionBy("part").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    before = F.col("start") + F.coalesce(F.sum(room).over(own), F.lit(0))
    moved = seq.join(ends.withColumn("part", part).join(starts, "part").select(grp, "lo", before.alias("start")), grp)
    return moved.select("sym", (F.col("t") - F.col("lo") + F.col("start")).alias("t"))
