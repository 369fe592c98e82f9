"""Planted workloads, accuracy measures, variants, baselines and the four event domains re-expressed on the given tables."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import metrics
from ..operators import forest, mine, sequence, windows
from ..operators.baselines import assembly, episode, plain, surrogate
from ..plans import budget
from ..sources import simulate
from ..session import written
from ..sources.tables import table
from . import mining

BIN_MS = 25
TOLERANT = {"rank": "leverage", "freq": "support"}
ACCURACY = "setting string, seconds_of_data double, ndcg double, recall double, kept string, theta string, status string"


def planted_seq(spark: SparkSession, d: str, name: str, bin_ms: int = BIN_MS, half: bool = False, seed: int = 1) -> tuple[DataFrame, int, simulate.Setting]:
    s = simulate.SETTINGS[name].with_(seed=seed)
    rows, t_ms = simulate.workload(spark, table(spark, d, "events"), s, half)
    return simulate.binned(rows, bin_ms), t_ms, s


def run_setting(spark: SparkSession, d: str, name: str, *, bin_ms: int = BIN_MS, k: int = 1000, bits: float = 1e9, half: bool = False, seed: int = 1, size: int | None = None, **options) -> tuple[mine.MineResult, DataFrame, float, int]:
    """(result, truth, seconds, span in ms) of the miner on one planted workload, with the limits and budget of the experiments."""
    seq, t_ms, s = planted_seq(spark, d, name, bin_ms, half, seed)
    s = s.with_(size=size) if size else s
    if size:
        rows, t_ms = simulate.workload(spark, table(spark, d, "events"), s, half)
        seq = simulate.binned(rows, bin_ms)
    delta, L = simulate.limits(s, bin_ms)
    n_wids = seq.select("t").distinct().count()
    options.setdefault("M", None if "theta_fixed" in options else budget.retention_budget(bits, n_wids))
    tolerance = options.pop("I", s.tolerance)
    began = time.time()
    found = mine.top_patterns(seq, s.size, k, L, delta, tolerance, **options)
    seconds = time.time() - began
    return found, simulate.truth(spark, s), seconds, t_ms


def accuracy(spark: SparkSession, d: str, name: str, **options) -> DataFrame:
    """One row for a setting: ndcg and recall at 5, what was kept at each size, the thresholds, and the outcome. Where the setting's budget can't hold
    what the first sizes need, the measures are null and the status says what would be needed, as in trials()."""
    try:
        found, truth, _, t_ms = run_setting(spark, d, name, **options)
    except budget.BudgetExceeded as reason:
        _, t_ms, _ = planted_seq(spark, d, name, options.get("bin_ms", BIN_MS), options.get("half", False), options.get("seed", 1))
        return spark.createDataFrame([(name, t_ms / 1000, None, None, None, None, f"out of memory: {reason}")], ACCURACY)
    stats = found.stats
    both = metrics.ndcg(found.patterns, truth, 5).crossJoin(metrics.recall(found.patterns, truth, 5))
    return both.select(F.lit(name).alias("setting"), F.lit(t_ms / 1000).alias("seconds_of_data"), "ndcg", "recall", F.lit(",".join(str(s["kept"]) for s in stats)).alias("kept"), F.lit(",".join(f"{s['theta']:g}" for s in stats)).alias("theta"), F.lit("ok").alias("status"))


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def compared(**variants: dict):
    """Accuracy of variants on a setting, side by side."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        rows = []
        for label, options in variants.items():
            options = dict(options)
            rows.append(accuracy(spark, d, options.pop("setting"), **options).withColumn("variant", F.lit(label)))
        return union(rows)

    return run


# --- the planted inputs themselves, with an SQL twin ---


def planted_input(name: str):
    def run(spark, d):
        return planted_seq(spark, d, name)[0]

    s = simulate.SETTINGS[name]
    draw = lambda *p: simulate.draw_sql(*p, dialect="duckdb")
    seed = str(s.seed)
    steps = ", ".join(map(str, simulate.STEPS))
    number = "k" if s.symbols <= 100 else "(k + 100 * (user_id % 10))"
    gaps = ", ".join(f"{draw(seed, 'p', str(j + 10))} % {s.most_gap} AS g{j}" for j in range(s.size - 1))
    noise = "0.0"
    rows = []
    for j in range(s.size):
        base = " + ".join(["start", *(f"g{i}" for i in range(j))])
        if s.sigma and j:
            shifts = []
            for g in range(1, j + 1):
                total = "(" * 11 + " + ".join(f"{draw(seed, 'p', 'i', str(g + 100), str(c))} / 2147483648.0::DOUBLE" + (")" if c else "") for c in range(12))
                shifts.append(f"({total} - 6.0::DOUBLE) * {s.sigma}::DOUBLE")
            noise = "(0.0::DOUBLE + " + ") + ".join(shifts) + ")"
            noise = "(" * (j - 1) + noise if j > 1 else noise
        at = f"CAST(floor({base} + {noise} + 0.5::DOUBLE) AS BIGINT)" if s.sigma else f"{base}"
        keep = f" WHERE {draw(seed, 'p', 'i', str(j + 50))} < {int(s.keep * 2**31)}" if s.keep < 1 else ""
        rows.append(f"SELECT CAST((base + step * {j}) % {s.symbols} AS INTEGER) AS sym, {at} AS ms FROM inst{keep}")
    sql = f"""
WITH e AS (SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, user_id, epoch_us(ts) AS us FROM events),
span AS (SELECT CAST(floor(count(*) / {2.0 * s.symbols} * 1000) AS BIGINT) AS t_ms, min(us) AS lo, max(us) AS hi FROM e),
bg AS (SELECT CAST({number} % {s.symbols} AS INTEGER) AS sym, CAST(floor((us - lo) * t_ms::DOUBLE / (hi - lo + 1)) AS BIGINT) AS ms FROM e CROSS JOIN span),
truth AS (SELECT p, {draw(seed, 'p', '1')} % {s.symbols} AS base, list_value({steps})[{draw(seed, 'p', '2')} % {len(simulate.STEPS)} + 1] AS step, {gaps} FROM range({s.patterns}) r(p)),
inst AS (SELECT truth.*, i, CAST(floor({draw(seed, 'p', 'i', '3')} * t_ms / 2147483648.0::DOUBLE) AS BIGINT) AS start FROM truth CROSS JOIN span CROSS JOIN LATERAL (SELECT unnest(range(greatest(1, CAST(floor({s.rate}::DOUBLE * t_ms / 1000) AS BIGINT)))) AS i)),
pl AS ({' UNION ALL '.join(rows)})
SELECT DISTINCT sym, ms // {BIN_MS} AS t FROM (SELECT sym, ms FROM bg UNION ALL SELECT pl.* FROM pl CROSS JOIN span WHERE ms >= 0 AND ms < t_ms) x
"""
    return run, sql


def planted_truth(spark, d):
    """The planted patterns, with the bins of the workload in which their first event stands."""
    seq, _, s = planted_seq(spark, d, "s1")
    bins = seq.groupBy("sym").agg(F.count("*").alias("bins"))
    rows = simulate.truth(spark, s).select("pattern", F.element_at("ev", 1).alias("sym"), mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"))
    return rows.join(bins, "sym", "left").select("pattern", "text", "bins")


# --- measures on fixed rankings ---

#: Pairs of a symbol and a group of users, ranked by their events; the wanted ones have a purchase in one of the first four groups, named in the other order.
_PAIRS_SQL = "SELECT CAST({k} AS INT) AS k, CAST(100 + user_id % 10 AS INT) AS u, event_type FROM events"
_SPARK_PAIRS = _PAIRS_SQL.format(k="get_json_object(props, '$.k')")
NS = (1, 2, 3, 5, 50)


def _ranking(spark, d) -> tuple[DataFrame, DataFrame]:
    table(spark, d, "events").createOrReplaceTempView("events")
    pairs = spark.sql(_SPARK_PAIRS)
    ranked = pairs.groupBy("k", "u").agg(F.count("*").alias("sup")).select(F.array("k", "u").alias("ev"), F.col("sup").cast("double").alias("freq"), "sup", F.array(F.lit(1).cast("long")).alias("gap"))
    return written(ranked, "ranked"), written(pairs.filter("event_type = 'purchase' and u < 104").select(F.array("u", "k").alias("ev")).distinct(), "wanted")


def ndcg_ties(spark, d):
    ranked, truth = _ranking(spark, d)
    return union([metrics.ndcg(ranked, truth, n).select(F.lit(n).alias("n"), F.round("ndcg", 9).alias("ndcg")) for n in NS])


def recall_ties(spark, d):
    ranked, truth = _ranking(spark, d)
    return union([metrics.recall(ranked, truth, n).select(F.lit(n).alias("n"), F.round("recall", 9).alias("recall")) for n in NS])


_NDCG = (
    "WITH c AS (SELECT k, u, count(*) AS f, max(CASE WHEN event_type = 'purchase' AND u < 104 THEN 1 ELSE 0 END) AS rel FROM (" + _PAIRS_SQL.format(k="json_extract_string(props, '$.k')") + ") e GROUP BY 1, 2), "
    "p AS (SELECT rel, rank() OVER (ORDER BY f DESC) AS first, count(*) OVER (PARTITION BY f) AS ties FROM c), w AS (SELECT sum(rel) AS wanted FROM p), "
    "places AS (SELECT unnest(range(1, 51)) AS r), ns AS (SELECT unnest([" + ", ".join(map(str, NS)) + "]) AS n)"
)
NDCG_SQL = _NDCG + " SELECT n, round(coalesce((SELECT sum(1 / log2(r + 1) / ties) FROM p JOIN places ON r >= first AND r < first + ties WHERE rel = 1 AND r <= n), 0) / (SELECT sum(1 / log2(r + 1)) FROM places, w WHERE r <= least(n, wanted)), 9) AS ndcg FROM ns"
RECALL_SQL = _NDCG + " SELECT n, round((SELECT sum(greatest(0, least(first + ties - 1, n) - first + 1) / ties::DOUBLE) FROM p WHERE rel = 1) / (SELECT wanted FROM w), 9) AS recall FROM ns"


# --- event domains ---


def clicks(spark, d) -> DataFrame:
    """(sym, t, row, session): the 100 symbols of events in 15-minute bins; sessions are users."""
    e = mining.symbols(table(spark, d, "events"))
    first = e.agg(F.min(sequence.bin_of(F.col("ts"), mining.WIDTH)).alias("t0"))
    return e.crossJoin(F.broadcast(first)).select("sym", (sequence.bin_of(F.col("ts"), mining.WIDTH) - F.col("t0")).alias("t"), F.col("event_id").alias("row"), F.col("user_id").alias("session"))


def order_lines(spark, d) -> DataFrame:
    """(sym, t, row, session): part names by day of shipping; sessions are orders."""
    li = table(spark, d, "lineitem").join(table(spark, d, "part").select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    coded, _ = sequence.encode(li, "p_name")
    return coded.select("sym", F.datediff("l_shipdate", F.lit("1992-01-01").cast("date")).cast("long").alias("t"), (F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("row"), F.col("l_orderkey").alias("session"))


def purity_of(seq: DataFrame, patterns: DataFrame, n: int, I: int, L: int, match: str) -> DataFrame:
    few = patterns.orderBy(F.desc("freq"), F.desc("sup")).limit(n).withColumn("pid", F.monotonically_increasing_id())
    return metrics.session_purity(seq, few.select("pid", "ev", "gap"), I, L, match)


def session_purity(spark, d):
    """Share of occurrences within one session, for the miner and its competitors."""
    seq = written(clicks(spark, d), "clicks")
    events = seq.select("sym", "t").distinct()
    L = 12
    found = {
        "tolerant": (mine.top_patterns(events, 3, 50, L, L - 1, 1, M=6000).patterns, 1, "cumulative"),
        "episode": (mine.top_patterns(events, 3, 50, L, L - 1, 1, match="exact", theta0=4, theta_fixed=12).patterns, 1, "exact"),
        "random": (plain.random_patterns(spark, 100, 3, 50, 5).withColumn("freq", -F.col("pid")).withColumn("sup", F.lit(0)), 1, "cumulative"),
    }
    rows = [purity_of(seq, p, 20, I, L, m).withColumn("method", F.lit(name)) for name, (p, I, m) in found.items()]
    return union(rows).select("method", "instances", F.round("purity", 6).alias("purity"))


def purity_fixed(spark, d):
    """The measure on two given patterns, with an SQL twin."""
    few = spark.sql("SELECT 0L AS pid, array(1, 2) AS ev, array(2L) AS gap UNION ALL SELECT 1L, array(5, 9), array(4L)")
    return metrics.session_purity(clicks(spark, d), few, 2, 12).select("instances", F.round("purity", 9).alias("purity"))


PURITY_SQL = f"WITH e AS (SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym, epoch_us(ts) // {mining.WIDTH} AS t, event_id, user_id FROM events), p(x, y, g) AS (VALUES (1, 2, 2), (5, 9, 4)), o AS (SELECT a.user_id = b.user_id AS pure FROM p JOIN e a ON a.sym = x JOIN e b ON b.sym = y AND b.t - a.t >= greatest(g - 2, 0) AND b.t - a.t < least(g + 2, 12)) SELECT count(*) AS instances, round(coalesce(avg(pure::INTEGER), 0), 9) AS purity FROM o"


def rain(spark, d, days: int = 1) -> DataFrame:
    """(sym, t): suppliers with a 3-day quantity of 60 or more, of the 100 with the largest mean quantity."""
    li = sequence.top_entities(table(spark, d, "lineitem"), "l_suppkey", F.col("l_quantity"), 100)
    day = F.datediff("l_shipdate", F.lit("1992-01-01").cast("date")).cast("long")
    per = li.groupBy(F.col("l_suppkey").alias("sym"), day.alias("t")).agg(F.sum("l_quantity").alias("q"))
    rolled = sequence.rolling_sum(per, "sym", "t", "q", 3).filter("rolled >= 60")
    return rolled.select(F.col("sym").cast("int").alias("sym"), F.floor(F.col("t") / days).cast("long").alias("t")).distinct()


RAIN_SQL = "WITH top AS (SELECT l_suppkey FROM lineitem GROUP BY 1 ORDER BY avg(l_quantity) DESC, 1 LIMIT 100), per AS (SELECT l_suppkey AS sym, datediff('day', DATE '1992-01-01', l_shipdate::DATE) AS t, sum(l_quantity) AS q FROM lineitem WHERE l_suppkey IN (SELECT l_suppkey FROM top) GROUP BY 1, 2), r AS (SELECT sym, t, sum(q) OVER (PARTITION BY sym ORDER BY t RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS x FROM per) SELECT CAST(sym AS INTEGER) AS sym, t FROM r WHERE x >= 60"


def traffic(spark, d, days: int = 1) -> DataFrame:
    """(sym, t): nation and segment pairs whose orders of a day reach 300,000."""
    o = table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    seg = F.element_at(F.create_map(*[F.lit(v) for kv in {"AUTOMOBILE": 0, "BUILDING": 1, "FURNITURE": 2, "HOUSEHOLD": 3, "MACHINERY": 4}.items() for v in kv]), F.col("c_mktsegment"))
    keyed = o.withColumn("sym", (F.col("c_nationkey") * 5 + F.coalesce(seg, F.lit(0))).cast("int"))
    events = sequence.threshold_events(keyed, "sym", "o_orderdate", sequence.DAY, F.sum("o_totalprice"), 300_000)
    return sequence.top_symbols(events.select("sym", F.floor(F.col("t") / days).cast("long").alias("t")).distinct(), 100)


TRAFFIC_SQL = "WITH k AS (SELECT CAST(c_nationkey * 5 + CASE c_mktsegment WHEN 'BUILDING' THEN 1 WHEN 'FURNITURE' THEN 2 WHEN 'HOUSEHOLD' THEN 3 WHEN 'MACHINERY' THEN 4 ELSE 0 END AS INTEGER) AS sym, epoch_us(o_orderdate) // 86400000000 AS t, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey), e AS (SELECT sym, t FROM k GROUP BY 1, 2 HAVING sum(o_totalprice) >= 300000) SELECT sym, t FROM e WHERE sym IN (SELECT sym FROM e GROUP BY 1 ORDER BY count(*) DESC, sym LIMIT 100)"


def stock(spark, d) -> DataFrame:
    """(sym, t): suppliers whose mean unit price moves by more than the 95th percentile of all moves, of the 101 with the largest mean trade."""
    li = sequence.top_entities(table(spark, d, "lineitem"), "l_suppkey", F.col("l_extendedprice"), 101)
    day = F.datediff("l_shipdate", F.lit("1992-01-01").cast("date")).cast("long")
    prices = li.groupBy("l_suppkey", day.alias("day")).agg(F.avg(F.col("l_extendedprice") / F.col("l_quantity")).alias("price"))
    moves = sequence.return_events(prices, "l_suppkey", "day", "price", 0.0)
    cut = moves.agg(F.percentile(F.abs("ret"), 0.95).alias("cut"))
    return moves.crossJoin(F.broadcast(cut)).filter(F.abs("ret") > F.col("cut")).select(F.col("sym").cast("int").alias("sym"), "t")


STOCK_SQL = "WITH top AS (SELECT l_suppkey FROM lineitem GROUP BY 1 ORDER BY avg(l_extendedprice) DESC, 1 LIMIT 101), p AS (SELECT l_suppkey, datediff('day', DATE '1992-01-01', l_shipdate::DATE) AS day, avg(l_extendedprice / l_quantity) AS price FROM lineitem WHERE l_suppkey IN (SELECT l_suppkey FROM top) GROUP BY 1, 2), r AS (SELECT l_suppkey, day, (price - lag(price) OVER w) / nullif(lag(price) OVER w, 0) AS ret FROM p WINDOW w AS (PARTITION BY l_suppkey ORDER BY day)), c AS (SELECT quantile_cont(abs(ret), 0.95) AS cut FROM r WHERE abs(ret) > 0) SELECT CAST(l_suppkey AS INTEGER) AS sym, day AS t FROM r, c WHERE abs(ret) > cut"


def places(spark, d) -> DataFrame:
    """(sym, x, y): places from the first two entries of the vectors."""
    return table(spark, d, "embeddings").select(F.col("vec_id").cast("int").alias("sym"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


def numbered(patterns: DataFrame) -> DataFrame:
    return patterns.withColumn("pid", F.monotonically_increasing_id())


def proximity(how: str, domain):
    def run(spark, d):
        rows = []
        for bins, L in ((1, 12), (3, 4)) if how == "mean" else ((1, 12), (2, 6)):
            for I in (1, 2, 3):
                found = mine.top_patterns(domain(spark, d, bins), 3, 100, L, L - 1, min(I, L - 1), M=5000).patterns
                rows.append(metrics.proximity(numbered(found), places(spark, d), 0.1 if how == "mean" else 0.3, how).select(F.lit(bins).alias("bin_days"), F.lit(I).alias("I"), "patterns", F.round("share", 6).alias("share")))
        return union(rows)

    return run


def proximity_fixed(how: str):
    def run(spark, d):
        few = spark.sql("SELECT pid, array(CAST(pid AS INT), CAST(pid * 3 % 50 + 50 AS INT), CAST(pid * 7 % 50 + 100 AS INT)) AS ev FROM range(50) AS r(pid)")
        return metrics.proximity(few, places(spark, d), 0.2 if how == "mean" else 0.6, how).select("patterns", F.round("share", 9).alias("share"))

    agg = "avg" if how == "mean" else "sum"
    return run, f"WITH p AS (SELECT pid, unnest([pid, pid * 3 % 50 + 50, pid * 7 % 50 + 100]) AS sym, unnest([1, 2, 3]) AS i FROM range(50) r(pid)), e AS (SELECT pid, i, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y FROM p JOIN embeddings ON vec_id = sym), d AS (SELECT a.pid, {agg}(sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y))) AS d FROM e a JOIN e b ON a.pid = b.pid AND a.i < b.i GROUP BY 1) SELECT count(*) AS patterns, round(avg(CASE WHEN d <= {0.2 if how == 'mean' else 0.6} THEN 1 ELSE 0 END), 9) AS share FROM d"


def same_sector(spark, d):
    """The three most frequent price patterns, with whether their suppliers share a nation and a region."""
    found = numbered(mine.top_patterns(stock(spark, d), 3, 3, 20, 19, 1, M=20_000, rank="support").patterns)
    s = table(spark, d, "supplier").join(table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    nation = metrics.same_group(found, s.select(F.col("s_suppkey").cast("int").alias("sym"), F.col("s_nationkey").alias("grp")))
    both = metrics.same_group(nation.withColumnRenamed("same_group", "same_nation"), s.select(F.col("s_suppkey").cast("int").alias("sym"), F.col("n_regionkey").alias("grp")))
    return both.select("text", "sup", "same_nation", F.col("same_group").alias("same_region"))


# --- baselines ---


def baseline_random(spark, d):
    """Random patterns over the symbols of the events."""
    symbols = mining.symbols(table(spark, d, "events")).agg(F.max("sym") + 1).first()[0]
    return plain.random_patterns(spark, symbols, 4, 40, 10).select("pid", mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"))


def _random_sql() -> str:
    draw = lambda *p: simulate.draw_sql(*p, dialect="duckdb")
    gaps = " || ',' || ".join(f"({draw('1', 'pid', str(j), '7')} % 11)" for j in range(1, 4))
    return f"WITH u AS (SELECT pid, s, {draw('1', 'pid', 's')} AS u FROM range(40) a(pid), (SELECT unnest(range(max(CAST(json_extract_string(props, '$.k') AS BIGINT)) + 1)) AS s FROM events) b), e AS (SELECT pid, string_agg(s, ',' ORDER BY u, s) AS ev FROM (SELECT *, row_number() OVER (PARTITION BY pid ORDER BY u, s) AS n FROM u) WHERE n <= 4 GROUP BY pid) SELECT pid, ev || '|' || {gaps} AS text FROM e"


def baseline_episode(spark, d):
    return mining.shown(episode.episodes(mining.seq(spark, d), 3, 11, 12, min_support=4, k=100))


def baseline_rules(spark, d):
    return episode.rules(mining.seq(spark, d), 11, 12, min_support=8).select("antecedent", "consequent", "lag", "sup", F.round("confidence", 9).alias("confidence"))


def baseline_surrogate(spark, d):
    """Pairs by p, for each of three dithers, with as many copies as the method asks for."""
    tests = [surrogate.test(mining.seq(spark, d), 2, 12, 11, min_support=5, dither=dither, k=100).withColumn("dither", F.lit(dither)) for dither in surrogate.DITHERS]
    return union(tests).select("dither", "text", "sup", F.round("p", 6).alias("p"))


def baseline_itemsets(spark, d):
    return surrogate.window_itemsets(mining.seq(spark, d), 4, 0.01).select(F.array_join("items", " ").alias("items"), "freq")


def baseline_pair_lags(spark, d):
    return assembly.pair_lags(mining.seq(spark, d), 11)


def baseline_assembly_pairs(spark, d):
    rows = [assembly.significant_pairs(mining.seq(spark, d), 11, null, fix).withColumn("preset", F.lit(name)) for name, (null, fix) in assembly.PRESETS.items()]
    return union(rows).select("preset", "a", "b", "lag", "n", F.round("p_adj", 9).alias("p_adj"))


def baseline_assembly(spark, d):
    seq, _, s = planted_seq(spark, d, "s1")
    delta, _ = simulate.limits(s, BIN_MS)
    return assembly.detect(seq, 3, delta, alpha=0.05).select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"), "sup", F.round("p", 12).alias("p"))


def baseline_scan_bins(spark, d):
    seqs = {b: planted_seq(spark, d, "s1", b)[0] for b in (25, 40, 60, 85)}
    deltas = {b: -(-100 // b) for b in seqs}
    return assembly.scan_bins(seqs, 2, deltas, alpha=0.01).select("bin", mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"), "sup")


SEEDS = (1, 2, 3)
#: Rows of a level, and seconds, beyond which a trial counts as out of memory or out of time. A trial is not stopped in mid-run: its seconds are held against the limit when it ends.
MOST_ROWS, MOST_SECONDS = 50_000_000, 100_000.0
#: Trials side by side where their seconds aren't shown: most of a trial are short jobs that leave cores idle.
AT_ONCE = 4
TRIAL = "setting string, method string, trial string, seed int, seconds_of_data double, ndcg double, recall double, seconds double, status string"


def _ranked(rows: DataFrame) -> DataFrame:
    for name in ("freq", "sup"):
        rows = rows if name in rows.columns else rows.withColumn(name, F.lit(0.0))
    return rows.select("ev", "gap", "freq", "sup")


def contenders(s: simulate.Setting, seq: DataFrame, delta: int, L: int, seed: int, bits: float = 1e9) -> dict[str, dict]:
    """method -> trial -> a function that gives its ranking, k = 1000."""
    M = budget.retention_budget(bits, seq.select("t").distinct().count())
    mined = lambda **o: lambda: mine.top_patterns(seq, s.size, 1000, L, delta, s.tolerance, row_limit=MOST_ROWS, **o).patterns
    found: dict[str, dict] = {"tolerant": {"adaptive": mined(M=M)}, "disjoint": {"adaptive": mined(M=M, match="disjoint")}}
    found["fixed"] = {str(theta): mined(theta_fixed=theta) for theta in (10, 20, 40, 80)}
    found["assembly"] = {f"{preset}@{alpha}": lambda p=preset, a=alpha: assembly.detect(seq, s.size, delta, alpha=a, preset=p, row_limit=MOST_ROWS) for preset in assembly.PRESETS for alpha in assembly.LEVELS}
    found["episode"] = {str(n): lambda n=n: episode.episodes(seq, s.size, delta, L, min_support=n, row_limit=MOST_ROWS) for n in (10, 20)}
    found["surrogate"] = {str(w): lambda w=w: surrogate.test(seq, s.size, L, delta, min_support=10, dither=w, row_limit=MOST_ROWS) for w in surrogate.DITHERS}
    found["random"] = {"uniform": lambda: plain.random_patterns(seq.sparkSession, s.symbols, s.size, 1000, delta, seed)}
    return found


def trials(spark: SparkSession, d: str, setting: str, methods: tuple[str, ...], *, seeds: tuple[int, ...] = SEEDS, halves: tuple[bool, ...] = (False,), bins: tuple[int, ...] = (BIN_MS,), most_seconds: float = MOST_SECONDS, bits: float = 1e9, only: dict[str, tuple[str, ...]] | None = None, at_once: int = 1) -> DataFrame:
    """One row per trial (TRIAL): accuracy, seconds and outcome. only: the trials of a method, by name; absent: all of them. at_once: trials that run side
    by side; their seconds are then of a shared machine, so only where seconds aren't shown."""

    def outcome(method: str, trial: str, run, truth: DataFrame, bin_ms: int, seed: int, t_ms: int) -> tuple:
        name, began = f"{trial}/{bin_ms}ms", time.time()
        try:
            found = written(_ranked(run()), "ranking")
            took = time.time() - began
            ndcg, recall = metrics.ndcg(found, truth, 5).first()[0], metrics.recall(found, truth, 5).first()[0]
            status = "ok" if took <= most_seconds else "out of time"
        except budget.BudgetExceeded:
            took, ndcg, recall, status = time.time() - began, 0.0, 0.0, "out of memory"
        return setting, method, name, seed, t_ms / 1000, float(ndcg), float(recall), took, status

    todo: list[tuple] = []
    for seed in seeds:
        for half in halves:
            for bin_ms in bins:
                seq, t_ms, s = planted_seq(spark, d, setting, bin_ms, half, seed)
                seq, (delta, L) = written(seq, "sequence"), simulate.limits(s, bin_ms)
                truth = simulate.truth(spark, s)
                for method, ways in contenders(s, seq, delta, L, seed, bits).items():
                    for trial, run in ways.items() if method in methods else ():
                        if only and method in only and trial not in only[method]:
                            continue
                        todo.append((method, trial, run, truth, bin_ms, seed, t_ms))
    with ThreadPoolExecutor(at_once) as pool:
        out = list(pool.map(lambda job: outcome(*job), todo))
    return spark.createDataFrame(out, TRIAL)


def best_averages(rows: DataFrame) -> DataFrame:
    """Of each method the trial with the best NDCG, averaged over the seeds."""
    keys = ["setting", "seconds_of_data", "method"]
    per = rows.groupBy(*keys, "trial").agg(F.avg("ndcg").alias("ndcg"), F.avg("recall").alias("recall"), F.avg("seconds").alias("seconds"), F.max("status").alias("status"), F.count("*").alias("seeds"))
    return plain.best_of(per, keys, "ndcg")


def methods_of(setting: str, seeds: tuple[int, ...], only: dict[str, tuple[str, ...]]):
    """NDCG@5 and recall@5 of the miner and its competitors on a setting: the best trial of each, averaged over seeds."""

    def run(spark, d):
        rows = trials(spark, d, setting, ("tolerant", "disjoint", "assembly", "episode", "surrogate", "random"), seeds=seeds, only=only, at_once=AT_ONCE)
        return best_averages(rows).select("setting", "method", "trial", "seeds", "status", F.round("ndcg", 6).alias("ndcg"), F.round("recall", 6).alias("recall"))

    return run


#: Trials of the registered comparisons; trials() itself runs all versions and levels.
REGISTERED = {"assembly": ("original@0.05", "poisson_holm@0.05", "poisson_bh@0.05"), "surrogate": ("4",), "episode": ("10",)}


def speed_up(rows: DataFrame) -> DataFrame:
    """rows of best_averages() with speed_up: the method's seconds over those of the tolerant miner."""
    mine_of = rows.filter("method = 'tolerant'").select("setting", "seconds_of_data", F.col("seconds").alias("own"))
    return rows.join(mine_of, ["setting", "seconds_of_data"]).withColumn("speed_up", F.col("seconds") / F.col("own")).drop("own")


def trade_off(rows: DataFrame) -> DataFrame:
    """rows with dominated: whether another one of the setting and span is at least as accurate and as fast, and better in one of them."""
    other = rows.select("setting", "seconds_of_data", F.col("method").alias("m"), F.col("trial").alias("t"), F.col("ndcg").alias("n"), F.col("seconds").alias("s"))
    better = (F.col("n") >= F.col("ndcg")) & (F.col("s") <= F.col("seconds")) & ((F.col("n") > F.col("ndcg")) | (F.col("s") < F.col("seconds")))
    return rows.join(other, ["setting", "seconds_of_data"]).groupBy(*rows.columns).agg(F.max(better).alias("dominated"))


def data_need(rows: DataFrame, least: float = 0.9) -> DataFrame:
    """(setting, method, seconds_of_data): the shortest span on which a method reaches the accuracy `least`; null where none does."""
    return rows.groupBy("setting", "method").agg(F.min(F.when(F.col("ndcg") >= least, F.col("seconds_of_data"))).alias("seconds_of_data"))


_SPANS = {"seeds": (1,), "halves": (False, True), "only": REGISTERED}


def _span_runs(spark, d, settings: tuple[str, ...], at_once: int = 1) -> DataFrame:
    return best_averages(union([trials(spark, d, name, ("tolerant", "assembly", "random"), at_once=at_once, **_SPANS) for name in settings]))


def span_scaling(spark, d):
    """Seconds and accuracy by span (the whole one and half of it), with the speed-up over competitors."""
    return speed_up(_span_runs(spark, d, ("s1", "s4"))).select("setting", "seconds_of_data", "method", F.round("ndcg", 6).alias("ndcg"), "seconds", "speed_up")


def symbol_scaling(spark, d):
    """Seconds and accuracy by number of symbols: 50, 200 and 1000."""
    return speed_up(_span_runs(spark, d, ("s1", "s3", "s3_1000"))).filter("seconds_of_data is not null").select("setting", "seconds_of_data", "method", F.round("ndcg", 6).alias("ndcg"), "seconds", "speed_up")


def trade_off_points(spark, d):
    """Accuracy against seconds on the settings without and with variation."""
    rows = union([trials(spark, d, name, ("tolerant", "fixed", "assembly", "random"), seeds=(1,), only=REGISTERED) for name in ("s1", "s4")])
    return trade_off(rows).select("setting", "method", "trial", F.round("ndcg", 6).alias("ndcg"), "seconds", "dominated")


def data_needs(spark, d):
    return data_need(_span_runs(spark, d, ("s1", "s4"), AT_ONCE))


def order_line_events(spark, d):
    """Sequence of the parts' order lines by day."""
    return order_lines(spark, d).groupBy("sym").agg(F.count("*").alias("lines"), F.min("t").alias("first_day"), F.max("t").alias("last_day"))


ORDER_LINES_SQL = "WITH w AS (SELECT p_name, row_number() OVER (ORDER BY p_name) - 1 AS sym FROM (SELECT DISTINCT p_name FROM part JOIN lineitem ON l_partkey = p_partkey WHERE p_name IS NOT NULL)) SELECT CAST(sym AS INTEGER) AS sym, count(*) AS lines, min(datediff('day', DATE '1992-01-01', l_shipdate::DATE)) AS first_day, max(datediff('day', DATE '1992-01-01', l_shipdate::DATE)) AS last_day FROM lineitem JOIN part ON l_partkey = p_partkey JOIN w USING (p_name) GROUP BY 1"


# --- cost ---


BUDGETS = (2000, 3000, 5000, 7000, 10000, 14000)
#: Minings of them side by side, where no seconds are shown. With four the driver went beyond 1500 MB in the check tool.
BUDGETS_AT_ONCE = 2


def cost_model(spark, d, timed: bool = False):
    """Predicted work M*E*delta*T*l and space M*T beside rows, bytes and seconds measured, at six budgets and two spans. Only where seconds are asked for,
    each mining runs alone and from the start; else those of a span share what doesn't depend on the budget, and run side by side."""

    def span_of(half: bool) -> tuple:
        seq, t_ms, s = planted_seq(spark, d, "s2_10", half=half)
        seq = written(seq, "sequence")
        lo, hi, E, n = seq.agg(F.min("t"), F.max("t"), F.countDistinct("sym"), F.countDistinct("t")).first()
        return mine.Shared(seq), t_ms, simulate.limits(s, BIN_MS), 0 if lo is None else hi - lo + 1, E, n

    def costs(job: tuple) -> tuple:
        M, (shared, t_ms, (delta, L), T, E, n) = job
        began = time.time()
        found = mine.top_patterns(shared.seq, 3, 1000, L, delta, 2, M=M, shared=None if timed else shared)
        posts = sum(x["posting_rows"] for x in found.stats)
        # a window of a pattern is a row of seven numbers
        return t_ms / 1000, M, float(M) * E * delta * T * 3, float(M) * T, posts, posts * 56, float((M / 2) * n / 8), time.time() - began if timed else None

    with ThreadPoolExecutor(1 if timed else BUDGETS_AT_ONCE) as pool:
        spans = list(pool.map(span_of, (False, True)))
        rows = list(pool.map(costs, [(M, span) for M in BUDGETS for span in spans]))
    for shared, *_ in spans:
        shared.close()
    return spark.createDataFrame(rows, "seconds_of_data double, M long, predicted_time double, predicted_space double, posting_rows long, posting_bytes long, bit_bytes double, seconds double")


def memory_slope(spark, d):
    """Slopes of log(posting bytes) against log(M), by span, and against log(T), by budget."""
    rows = written(cost_model(spark, d), "costs").select("seconds_of_data", "M", F.log("M").alias("log_m"), F.log("seconds_of_data").alias("log_t"), F.log(F.col("posting_bytes").cast("double")).alias("log_y"))
    by_m = rows.groupBy(F.concat(F.lit("M at "), F.round("seconds_of_data", 1).cast("string"), F.lit(" s")).alias("against")).agg(F.round(F.regr_slope("log_y", "log_m"), 6).alias("slope"))
    by_t = rows.groupBy(F.concat(F.lit("T at M = "), F.col("M").cast("string")).alias("against")).agg(F.round(F.regr_slope("log_y", "log_t"), 6).alias("slope"))
    return by_m.unionByName(by_t)


def node_saving(spark, d):
    """Saving of the prefix forest in percent, by setting, with an average row."""
    rows = []
    for name in ("s1", "s2_10", "s2_20", "s4", "s5"):
        found, _, _, _ = run_setting(spark, d, name)
        levels = union([x.select("ev", "gap") for x in found.levels]).withColumn("pid", F.monotonically_increasing_id())
        rows.append(forest.space_reduction(levels).select(F.lit(name).alias("setting"), "saving"))
    return union(rows).rollup("setting").agg(F.round(F.avg("saving"), 3).alias("saving"))


def guarded(spark, d):
    """Outcome of runs that are given too few rows: out of memory is a status, not a crash."""
    out = []
    for name, limit in (("fits", None), ("does not", 1000)):
        try:
            mine.top_patterns(mining.seq(spark, d), 3, 50, 12, 11, 1, M=6000, row_limit=limit)
            out.append((name, "ok"))
        except budget.BudgetExceeded:
            out.append((name, "out of memory"))
    return spark.createDataFrame(out, "run string, status string")


_SMALL = f"WITH seq AS (SELECT DISTINCT sym, t FROM ({mining.SEQ_SQL}) s0)"
PAIRS = {
    **{f"planted_{n}": planted_input(n) for n in ("s1", "s2_10", "s3", "s4", "s5")},
    "planted_truth": (planted_truth, None),
    "ndcg_fractional_ties": (ndcg_ties, NDCG_SQL),
    "recall_at_n": (recall_ties, RECALL_SQL),
    "session_purity": (purity_fixed, PURITY_SQL),
    "clicks_purity_by_method": (session_purity, None),
    "precip_events": (rain, RAIN_SQL),
    "traffic_events": (traffic, TRAFFIC_SQL),
    "stock_events": (stock, STOCK_SQL),
    "proximity_mean": proximity_fixed("mean"),
    "proximity_sum": proximity_fixed("sum"),
    "precip_proximity": (proximity("mean", rain), None),
    "traffic_proximity": (proximity("sum", traffic), None),
    "same_sector": (same_sector, None),
    "baseline_random": (baseline_random, _random_sql()),
    "baseline_episode": (baseline_episode, None),
    "baseline_rules": (baseline_rules, _SMALL + " SELECT a.sym AS antecedent, b.sym AS consequent, b.t - a.t AS lag, count(*) AS sup, round(count(*) / (SELECT count(*) FROM seq z WHERE z.sym = a.sym)::DOUBLE, 9) AS confidence FROM seq a JOIN seq b ON b.t >= a.t AND b.t <= a.t + 11 AND a.sym <> b.sym GROUP BY 1, 2, 3 HAVING count(*) >= 8"),
    "baseline_surrogate": (baseline_surrogate, None),
    "baseline_itemsets": (baseline_itemsets, None),
    "baseline_pair_lags": (baseline_pair_lags, _SMALL + " SELECT a.sym AS a, b.sym AS b, b.t - a.t AS lag, count(*) AS n FROM seq a JOIN seq b ON b.t >= a.t AND b.t <= a.t + 11 AND a.sym <> b.sym GROUP BY 1, 2, 3"),
    "baseline_assembly_pairs": (baseline_assembly_pairs, None),
    "baseline_assembly": (baseline_assembly, None),
    "baseline_scan_bins": (baseline_scan_bins, None),
    **{f"methods_{n}": (methods_of(n, SEEDS if n in ("s1", "s4") else (1,), REGISTERED), None) for n in ("s1", "s2_10", "s2_20", "s3", "s4", "s5")},
    "span_scaling": (span_scaling, None),
    "symbol_scaling": (symbol_scaling, None),
    "trade_off_points": (trade_off_points, None),
    "data_need": (data_needs, None),
    "order_line_events": (order_line_events, ORDER_LINES_SQL),
    "accuracy_s3": (compared(tolerant={"setting": "s3"}), None),
    "accuracy_s5": (compared(tolerant={"setting": "s5"}, disjoint={"setting": "s5", "match": "disjoint"}), None),
    "accuracy_s1": (compared(tolerant={"setting": "s1"}), None),
    "accuracy_s2": (compared(tolerant={"setting": "s2_20"}, disjoint={"setting": "s2_20", "match": "disjoint"}), None),
    "accuracy_s4": (compared(tolerant={"setting": "s4"}, disjoint={"setting": "s4", "match": "disjoint"}), None),
    "ablation_threshold": (compared(**{f"{n}_{t or 'adaptive'}": {"setting": n, "theta_fixed": t} if t else {"setting": n} for n in ("s1", "s4") for t in (0, 10, 20, 40, 80)}), None),
    "sweep_budget": (compared(**{f"m{b:.0e}": {"setting": "s2_10", "bits": b} for b in (3e7, 6e7, 1e8, 2e8, 5e8, 1e9)}), None),
    "sweep_bins": (compared(**{f"bin{b}": {"setting": "s2_10", "bin_ms": b} for b in (15, 25, 40)}), None),
    "sweep_size": (compared(**{f"size{n}": {"setting": "s4", "size": n} for n in (5, 6, 7)}), None),
    "cost_model": (partial(cost_model, timed=True), None),
    "memory_slope": (memory_slope, None),
    "node_saving": (node_saving, None),
    "guarded_runs": (guarded, None),
}

QUERIES = {name: run for name, (run, _) in PAIRS.items()}
ORACLES = {name: text for name, (_, text) in PAIRS.items() if text}
