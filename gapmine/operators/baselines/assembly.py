"""Assembly detection: significant lags between pairs, then agglomeration."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ...functions import freq, tails
from ...plans import budget
from ...session import written
from .. import joins, occurrences, sequence

#: Null model and correction of the five versions.
PRESETS = {
    "original": ("shifted_lag", "bonferroni"),
    "poisson_holm": ("poisson", "holm"),
    "poisson_bh": ("poisson", "bh"),
    "binomial_bonferroni": ("binomial", "bonferroni"),
    "binomial_none": ("binomial", "none"),
}
LEVELS = (0.01, 0.05, 0.1, 0.2, 1.0)


def pair_lags(seq: DataFrame, delta: int) -> DataFrame:
    """(a, b, lag, n): how often b follows a after `lag` bins, 0 to delta."""
    left, right = seq.select(F.col("sym").alias("a"), F.col("t").alias("ta")), seq.select(F.col("sym").alias("b"), F.col("t").alias("tb"))
    pairs = joins.range_join(left, right, "ta", "tb", 0, delta).filter("a <> b")
    return pairs.groupBy("a", "b", (F.col("tb") - F.col("ta")).alias("lag")).agg(F.count("*").alias("n"))


def corrected(tests: DataFrame, p: str, correction: str, total: int) -> DataFrame:
    """tests with p_adj. Ranks are taken over the tests, one row per pair."""
    if correction == "none":
        return tests.withColumn("p_adj", F.col(p))
    if correction == "bonferroni":
        return tests.withColumn("p_adj", F.least(F.col(p) * total, F.lit(1.0)))
    up = Window.orderBy(p, "a", "b")
    ranked = tests.withColumn("r", F.row_number().over(up))
    if correction == "holm":
        raw = ranked.withColumn("p_adj", F.least(F.col(p) * (total - F.col("r") + 1), F.lit(1.0)))
        return raw.withColumn("p_adj", F.max("p_adj").over(up.rowsBetween(Window.unboundedPreceding, 0))).drop("r")
    raw = ranked.withColumn("p_adj", F.least(F.col(p) * total / F.col("r"), F.lit(1.0)))
    return raw.withColumn("p_adj", F.min("p_adj").over(up.rowsBetween(0, Window.unboundedFollowing))).drop("r")


def significant_pairs(seq: DataFrame, delta: int, null: str = "poisson", correction: str = "bonferroni") -> DataFrame:
    """(a, b, lag, n, expected, p, p_adj): the best lag of each ordered pair; the number of lags tried is part of the correction."""
    lags = pair_lags(seq, delta)
    T = max(1, sequence.span(seq))
    best = lags.groupBy("a", "b").agg(F.max_by("lag", F.struct("n", -F.col("lag"))).alias("lag"), F.max("n").alias("n"), F.sum("n").alias("all_n"))
    sup = freq.event_support(seq)
    rows = best.join(sup.toDF("a", "sup_a"), "a").join(sup.toDF("b", "sup_b"), "b")
    by_chance = F.col("sup_a") * F.col("sup_b") / F.lit(float(T))
    # shifted_lag: the pair's own other lags say what is to be expected
    expected = (F.greatest((F.col("all_n") - F.col("n")) / F.lit(float(max(1, delta))), F.lit(1.0 / (delta + 1)))) if null == "shifted_lag" else by_chance
    rows = rows.withColumn("expected", expected).withColumn("trials", F.least("sup_a", "sup_b"))
    tail = F.pandas_udf(tails.tail_series("binomial" if null == "binomial" else "poisson"), "double")
    rows = rows.withColumn("p", F.least(tail("n", "expected", "trials") * (delta + 1), F.lit(1.0)))
    symbols = sup.count()
    return corrected(rows, "p", correction, max(1, symbols * (symbols - 1))).select("a", "b", "lag", "n", "expected", "p", "p_adj")


def detect(seq: DataFrame, l: int, delta: int, *, alpha: float = 0.05, preset: str = "poisson_bh", row_limit: int = 200_000_000) -> DataFrame:
    """(ev, gap, sup, p): assemblies of size l, grown by one significant pair at a time. All of them go on; a size whose candidates would meet more
    than row_limit events raises BudgetExceeded, so that a run is whole or reported as out of memory."""
    null, correction = PRESETS[preset]
    pairs = written(significant_pairs(seq, delta, null, correction).filter(F.col("p_adj") <= alpha), "pairs")
    grown = pairs.select(F.array("a", "b").alias("ev"), F.array("lag").cast("array<bigint>").alias("gap"), F.col("n").alias("sup"), F.col("p_adj").alias("p"))
    T = max(1, sequence.span(seq))
    sup = freq.event_support(seq)
    tail = F.pandas_udf(tails.tail_series("poisson"), "double")
    for size in range(3, l + 1):
        seeds = written(grown, "seeds")
        nexts = pairs.select(F.col("a").alias("last"), F.col("b").alias("sym"), F.col("lag").alias("step"))
        cands = seeds.withColumn("last", F.element_at("ev", -1)).join(nexts, "last").filter(~F.array_contains("ev", F.col("sym")))
        cands = cands.withColumn("cid", F.monotonically_increasing_id())
        cands = written(cands.select("cid", F.concat("ev", F.array("sym")).alias("ev"), F.concat("gap", F.array("step")).alias("gap"), F.col("sup").alias("prefix_sup"), "sym", "p"), "candidates")
        meets = cands.join(sup.toDF("sym", "n"), "sym").agg(F.coalesce(F.sum(F.col("n") * size), F.lit(0))).first()[0]
        if meets > row_limit:
            raise budget.BudgetExceeded(f"candidates of size {size} meet about {meets} events")
        joint = occurrences.exact(seq, cands.select(F.col("cid").alias("pid"), "ev", "gap")).select(F.col("pid").alias("cid"), "sup")
        rows = cands.join(joint, "cid").join(sup.toDF("sym", "event_sup"), "sym")
        rows = rows.withColumn("q", tail("sup", F.col("prefix_sup") * F.col("event_sup") / F.lit(float(T)), F.col("prefix_sup")))
        grown = rows.filter(F.col("q") <= alpha).select("ev", "gap", "sup", F.greatest("p", "q").alias("p"))
    return grown.filter(F.size("ev") == l).withColumn("freq", -F.col("p"))


def scan_bins(seqs: dict[int, DataFrame], l: int, deltas: dict[int, int], **options) -> DataFrame:
    """Assemblies of several bin widths; of equal compositions the one with the lowest p stays, with its width."""
    out = None
    for width, seq in seqs.items():
        rows = detect(seq, l, deltas[width], **options).withColumn("bin", F.lit(width))
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy(F.array_sort("ev").alias("events")).agg(F.min_by(F.struct("ev", "gap", "sup", "p", "freq", "bin"), F.struct("p", "bin")).alias("m")).select("m.*")
