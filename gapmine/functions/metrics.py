"""Accuracy and indirect quality measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def merge_compositions(patterns: DataFrame, composition: str = "set", freq: str = "freq") -> DataFrame:
    """(events, freq, sup, gaps): patterns of the same events, gaps aside, as one; composition='sequence' keeps their order apart."""
    events = F.array_sort("ev") if composition == "set" else F.col("ev")
    return patterns.groupBy(events.alias("events")).agg(F.max(freq).alias("freq"), F.sum("sup").alias("sup"), F.sort_array(F.collect_set("gap")).alias("gaps"))


def _ranked(ranked: DataFrame, truth: DataFrame, composition: str) -> DataFrame:
    """(events, first, ties, relevant): the tie block of each composition."""
    score = Window.orderBy(F.desc("freq"))
    events = F.array_sort("ev") if composition == "set" else F.col("ev")
    wanted = truth.select(events.alias("events")).distinct().withColumn("relevant", F.lit(1))
    blocks = ranked.join(wanted, "events", "left")
    return blocks.withColumn("first", F.rank().over(score)).withColumn("ties", F.count("*").over(Window.partitionBy("freq"))).withColumn("relevant", F.coalesce("relevant", F.lit(0)))


def ndcg(patterns: DataFrame, truth: DataFrame, n: int, composition: str = "set") -> DataFrame:
    """One row, ndcg: ranked compositions against the true ones. Tied compositions share the mean of their places; places beyond n count 0.

    The ranking window sees one row per composition of the output, k at most."""
    blocks = _ranked(merge_compositions(patterns, composition), truth, composition)
    last = F.least(F.col("first") + F.col("ties") - 1, F.lit(n))
    places = F.when(last >= F.col("first"), F.sequence(F.col("first"), last)).otherwise(F.array().cast("array<int>"))
    gain = F.aggregate(places.cast("array<double>"), F.lit(0.0), lambda a, r: a + 1 / F.log2(r + 1)) / F.col("ties")
    dcg = blocks.filter("relevant = 1").agg(F.coalesce(F.sum(gain), F.lit(0.0)).alias("dcg"))
    events = F.array_sort("ev") if composition == "set" else F.col("ev")
    wanted = truth.select(events.alias("events")).distinct().agg(F.count("*").alias("n"))
    ideal = F.aggregate(F.sequence(F.lit(1), F.greatest(F.least(F.col("n").cast("int"), F.lit(n)), F.lit(1))).cast("array<double>"), F.lit(0.0), lambda a, r: a + 1 / F.log2(r + 1))
    return dcg.crossJoin(wanted).select((F.col("dcg") / ideal).alias("ndcg"))


def recall(patterns: DataFrame, truth: DataFrame, n: int, composition: str = "set") -> DataFrame:
    """One row, recall: the share of true compositions among the first n; a tie block that crosses n counts in proportion."""
    blocks = _ranked(merge_compositions(patterns, composition), truth, composition)
    inside = F.greatest(F.lit(0), F.least(F.col("first") + F.col("ties") - 1, F.lit(n)) - F.col("first") + 1) / F.col("ties")
    found = blocks.filter("relevant = 1").agg(F.coalesce(F.sum(inside), F.lit(0.0)).alias("found"))
    events = F.array_sort("ev") if composition == "set" else F.col("ev")
    return found.crossJoin(truth.select(events.alias("events")).distinct().agg(F.count("*").alias("n"))).select((F.col("found") / F.col("n")).alias("recall"))


def average(runs: DataFrame, keys: list[str], measure: str) -> DataFrame:
    return runs.groupBy(*keys).agg(F.avg(measure).alias(measure))


#: What rows of counted occurrences stand for: all of them, those without any session, those whose events are of one session or of none.
ALL, NO_SESSION, ONE_SESSION = 0, 1, 2
#: In a join of such rows with those of the next event: a key for rows that may meet any session.
_ANY = 3
#: Symbols of a pattern's place up to which rows of others are filtered out before the join.
MOST_LISTED = 1000


def instances(seq: DataFrame, patterns: DataFrame, I: int, L: int, match: str = "cumulative", by: str | None = None) -> DataFrame:
    """(pid, wid, at array, plus the sequence's own row ids in `rows`): every occurrence of each pattern, by a chain of joins on segments of time.
    by: a column of seq; then occurrences are counted, not listed: (pid, wid, kind, own, n), with kind ALL, NO_SESSION or ONE_SESSION (of by = own).

    seq: sym, t and row (any id). Patterns are few (a ranking's output) and are broadcast up to a bound."""
    from ..operators.mine import BROADCAST_ROWS

    few = F.broadcast(patterns) if patterns.count() <= BROADCAST_ROWS else patterns
    size = patterns.select(F.max(F.size("ev"))).first()[0] or 0
    seg = F.floor(F.col("t") / F.lit(L + I)).cast("long")
    symbols = patterns.agg(F.lit(0), *(F.collect_set(F.get("ev", F.lit(j))) for j in range(size))).first()[1:]

    def rows_at(j: int) -> DataFrame:
        """The rows that a pattern's event j can be, counted by session if that is asked for."""
        rows = seq.filter(F.col("sym").isin(symbols[j])) if j < size and len(symbols[j]) <= MOST_LISTED else seq
        if by is None:
            return rows
        none = F.lit(None).cast(seq.schema[by].dataType)
        kinds = F.array(F.struct(F.lit(ALL).alias("kind"), none.alias("own")), F.struct(F.when(F.col(by).isNull(), NO_SESSION).otherwise(ONE_SESSION).alias("kind"), F.col(by).alias("own")))
        return rows.select("sym", "t", F.explode(kinds).alias("of")).groupBy("sym", "t", "of.kind", "of.own").agg(F.count("*").alias("n"))

    def next_at(j: int) -> DataFrame:
        own = [F.col("row").alias("next_row")] if by is None else [F.col(c).alias(f"next_{c}") for c in ("kind", "own", "n")]
        events = rows_at(j).select(F.col("sym").alias("next_sym"), F.col("t").alias("next_t"), *own, F.explode(F.array(seg, seg - 1)).alias("next_seg"))
        return events if by is None else events.withColumn("next_key", F.explode(_meets("next_kind", after=True)))

    carried = ["pid", "ev", "gap", "seg", "wid"]
    found = rows_at(0).withColumn("seg", seg).withColumn("wid", F.col("t")).join(few.select("pid", "ev", "gap"), F.col("sym") == F.col("ev")[0])
    found = found.select(*carried, "kind", "own", "n") if by is not None else found.select(*carried, F.array("t").alias("at"), F.array("row").alias("rows"))
    for j in range(1, size):
        so_far = F.aggregate(F.slice("gap", 1, j), F.lit(0).cast("long"), lambda a, g: a + g)
        events = next_at(j)
        near = (F.col("seg") == F.col("next_seg")) & (F.col("ev")[j] == F.col("next_sym"))
        off = F.col("next_t") - F.col("wid")
        fits = ((off == so_far) if match == "exact" else (off >= so_far - I) & (off < so_far + I)) & (off >= 0) & (off < L)
        if by is None:
            found = found.join(events, near).filter(fits).select(*carried, F.concat("at", F.array("next_t")).alias("at"), F.concat("rows", F.array("next_row")).alias("rows"))
            continue
        keyed = found.withColumn("key", F.explode(_meets("kind", after=False)))
        # a session only meets itself, all others go by the kind alone
        owner = lambda key, own: F.when(F.col(key) == ONE_SESSION, F.col(own))
        joined = keyed.join(events, near & (F.col("key") == F.col("next_key")) & owner("key", "own").eqNullSafe(owner("next_key", "next_own"))).filter(fits)
        later = F.col("key") == NO_SESSION
        joined = joined.select(*carried, F.when(later, F.col("next_kind")).otherwise(F.col("kind")).alias("kind"), F.when(later, F.col("next_own")).otherwise(F.col("own")).alias("own"), (F.col("n") * F.col("next_n")).alias("n"))
        found = joined.groupBy(*carried, "kind", "own").agg(F.sum("n").alias("n"))
    return found.select("pid", "wid", "kind", "own", "n") if by is not None else found.select("pid", "wid", "at", "rows")


def _meets(kind: str, after: bool):
    """The keys under which a row meets those of the next event (after: of the events before). All meet all. What has no session meets what has none and any
    one session; one session meets itself and what has none."""
    other = (F.array(F.lit(NO_SESSION), F.lit(_ANY)), F.array(F.lit(NO_SESSION), F.lit(ONE_SESSION))) if after else (F.array(F.lit(NO_SESSION)), F.array(F.lit(ONE_SESSION), F.lit(_ANY)))
    return F.when(F.col(kind) == ALL, F.array(F.lit(ALL))).when(F.col(kind) == NO_SESSION, other[0]).otherwise(other[1])


def session_purity(seq: DataFrame, patterns: DataFrame, I: int, L: int, match: str = "cumulative") -> DataFrame:
    """One row, instances and purity: the share of occurrences whose events all come from one session. seq: sym, t, row, session."""
    # occurrences are counted: those of a window are the product of its events' rows, too many to list where bins are full
    found = instances(seq, patterns, I, L, match, by="session")
    of = lambda kind: F.coalesce(F.sum(F.when(F.col("kind") == kind, F.col("n"))), F.lit(0).cast("long"))
    both = found.agg(of(ALL).alias("instances"), of(ONE_SESSION).alias("pure"))
    return both.select("instances", F.when(F.col("instances") > 0, F.col("pure") / F.col("instances")).otherwise(F.lit(0.0)).alias("purity"))


def proximity(patterns: DataFrame, places: DataFrame, limit: float, how: str = "mean") -> DataFrame:
    """One row, share: patterns whose events' places (sym, x, y) are close by the mean or the sum of all pairwise distances."""
    ends = patterns.select("pid", F.posexplode("ev").alias("i", "sym")).join(places, "sym")
    a, b = ends.alias("a"), ends.alias("b")
    pairs = a.join(b, (F.col("a.pid") == F.col("b.pid")) & (F.col("a.i") < F.col("b.i")))
    d = F.sqrt(F.pow(F.col("a.x") - F.col("b.x"), 2) + F.pow(F.col("a.y") - F.col("b.y"), 2))
    per = pairs.groupBy(F.col("a.pid").alias("pid")).agg((F.avg(d) if how == "mean" else F.sum(d)).alias("d"))
    return per.agg(F.count("*").alias("patterns"), F.coalesce(F.avg((F.col("d") <= limit).cast("int")), F.lit(0.0)).alias("share"))


def same_group(patterns: DataFrame, groups: DataFrame) -> DataFrame:
    """patterns with same_group: whether all their events belong to one group (sym, grp)."""
    ends = patterns.select("pid", F.explode("ev").alias("sym")).join(groups, "sym")
    per = ends.groupBy("pid").agg((F.countDistinct("grp") == 1).alias("same_group"))
    return patterns.join(per, "pid")
