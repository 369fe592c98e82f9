"""Preparation, windows, measures, the miner and its variants, on the events table in 15-minute bins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import freq, metrics
from ..operators import bitmap, forest, mine, patterns, sequence, sqlgen, windows
from ..operators.baselines import plain
from ..plans import budget
from ..sources import tables

#: Bin width in microseconds; window span, largest gap and tolerance in bins; patterns wanted; budget.
WIDTH, L, DELTA, I, K, M = 900_000_000, 12, 11, 1, 200, 6000

SEQ_SQL = f"SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym, epoch_us(ts) // {WIDTH} - (SELECT min(epoch_us(ts) // {WIDTH}) FROM events) AS t FROM events"
SPARK_SEQ_SQL = f"SELECT CAST(get_json_object(props, '$.k') AS INT) AS sym, unix_micros(CAST(ts AS TIMESTAMP)) DIV {WIDTH} - (SELECT min(unix_micros(CAST(ts AS TIMESTAMP)) DIV {WIDTH}) FROM events) AS t FROM events"
TOY_SQL = "SELECT * FROM (VALUES " + ", ".join(f"({ord(s) - 65}, {t})" for s, t in tables.TOY) + ") v(sym, t)"
_HEAD = f"seq AS (SELECT DISTINCT sym, t FROM ({SEQ_SQL}) s0 WHERE sym IS NOT NULL), es AS (SELECT sym, count(*) AS sup FROM seq GROUP BY sym), n AS (SELECT max(t) - min(t) + 1 AS t FROM seq)"


def events(spark: SparkSession, d: str) -> DataFrame:
    return tables.table(spark, d, "events")


def symbols(df: DataFrame) -> DataFrame:
    return df.withColumn("sym", F.get_json_object("props", "$.k").cast("int"))


def seq(spark: SparkSession, d: str) -> DataFrame:
    return sequence.discretize(symbols(events(spark, d)), "sym", "ts", WIDTH)


def ctes(l: int, **options) -> str:
    return "WITH " + ",\n".join([_HEAD, *sqlgen.mining_ctes(l, L, DELTA, options.pop("tolerance", I), dialect="duckdb", **options)])


def shown(df: DataFrame) -> DataFrame:
    """Rankings with rounded values, as both engines print them."""
    return df.select("text", "sup", F.round("exp", 6).alias("exp"), F.round("leverage", 6).alias("leverage"))


def shown_sql(sql: str) -> str:
    return f"SELECT text, sup, round(exp, 6) AS exp, round(leverage, 6) AS leverage FROM ({sql}) r"


def mined(spark: SparkSession, d: str, l: int, **options) -> mine.MineResult:
    return mine.top_patterns(seq(spark, d), l, K, L, DELTA, options.pop("I", I), **options)


def pair_support(match: str, tolerance: int):
    def run(spark: SparkSession, d: str) -> DataFrame:
        s = seq(spark, d)
        index = windows.postings(s, L)
        near = windows.grid(index, tolerance, match, off_cap=DELTA).filter(F.col("g") * tolerance <= DELTA)
        rows = windows.starts(s, L).select("wid", F.col("sym").alias("s1")).join(near.select("wid", F.col("sym").alias("s2"), F.col("g").alias("g1")), "wid").filter("s1 <> s2")
        return rows.groupBy("s1", "s2", (F.col("g1") * tolerance).alias("gap")).agg(F.count("*").alias("sup")).filter("sup >= 2")

    sql = ctes(2, match=match, tolerance=tolerance) + f" SELECT s1, s2, g1 * {tolerance} AS gap, sup FROM c2"
    return run, sql


def top_by(rank: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        found = mine.top_patterns(seq(spark, d), 2, 50, L, DELTA, I, rank=rank).patterns
        return found.select("text", "sup", F.round("freq", 5).alias("freq"))

    sql = "SELECT text, sup, round(freq, 5) AS freq FROM (" + sqlgen.mining_sql(SEQ_SQL, 2, 50, L, DELTA, I, dialect="duckdb", rank=rank) + ") r"
    return run, sql


def miner(l: int, **options):
    sql_options = {k: v for k, v in options.items() if k in ("match", "theta_fixed", "suffix_check", "M", "theta0")}
    return (lambda spark, d: shown(mined(spark, d, l, **options).patterns)), shown_sql(sqlgen.mining_sql(SEQ_SQL, l, K, L, DELTA, options.get("I", I), dialect="duckdb", **sql_options))


def toy_miner(l: int, I: int, delta: int, **options):
    """All patterns of the worked example at size l."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        return mine.top_patterns(tables.toy(spark), l, 10_000, 4, delta, I, **options).patterns.select("text", "sup")

    return run, "SELECT text, sup FROM (" + sqlgen.mining_sql(TOY_SQL, l, 10_000, 4, delta, I, dialect="duckdb", **options) + ") r"


def bin_events(spark, d):
    return seq(spark, d)


def symbol_dictionary(spark, d):
    return sequence.symbol_dictionary(events(spark, d), "event_type")


def top_symbols(spark, d):
    return sequence.top_symbols(seq(spark, d), 10)


def top_entities(spark, d):
    return sequence.top_entities(tables.table(spark, d, "lineitem"), "l_suppkey", F.col("l_quantity"), 5).select("l_orderkey", "l_linenumber", "l_suppkey")


def period_slice(spark, d):
    return sequence.period(events(spark, d), "ts", "2024-01-05 00:00:00", "2024-01-06 12:00:00").select("event_id", "user_id")


def busiest_day(spark, d):
    return sequence.busiest_period(events(spark, d), "ts", "day").select("event_id", "event_type")


def span(spark, d):
    return seq(spark, d).agg((F.max("t") - F.min("t") + 1).alias("span"))


def grouped_sequences(spark, d):
    rows = symbols(events(spark, d)).select(F.col("event_type").alias("grp"), "sym", sequence.bin_of(F.col("ts"), 3_600_000_000).alias("t")).distinct()
    return sequence.apart(rows, "grp", L)


def windows_postings(spark, d):
    return windows.postings(seq(spark, d), L).groupBy("sym", "off").agg(F.count("*").alias("wids"), F.min("wid").alias("first_wid"), F.max("wid").alias("last_wid"))


def window_content(spark, d):
    rows = windows.postings(seq(spark, d), L).groupBy("wid").agg(F.sort_array(F.collect_list(F.struct("off", "sym"))).alias("e"))
    return rows.select("wid", F.array_join(F.transform("e", lambda x: F.concat_ws("@", x["sym"].cast("string"), x["off"].cast("string"))), " ").alias("content"))


def start_postings(spark, d):
    return windows.starts(seq(spark, d), L).select("wid", "sym")


def posting_cardinality(spark, d):
    return windows.postings(seq(spark, d), L).select("sym", "off").distinct().agg(F.count("*").alias("w"))


def complete_edge(spark, d):
    return windows.postings(seq(spark, d), L, edge="complete").groupBy("off").agg(F.count("*").alias("n"))


def closed_span(spark, d):
    return windows.postings(seq(spark, d), L, closed_span=True).groupBy("off").agg(F.count("*").alias("n"))


def event_support(spark, d):
    return freq.event_support(seq(spark, d))


def expected_support(spark, d):
    s = seq(spark, d)
    sup, T = freq.event_support(s), sequence.span(s)
    a, b = sup.toDF("s1", "sup1"), sup.toDF("s2", "sup2")
    pairs = a.join(b, F.col("s1") < F.col("s2"))
    return pairs.select("s1", "s2", F.round(freq.expected_support(F.array("sup1", "sup2"), T), 6).alias("exp"))


def triples_relaxed(spark, d):
    return mined(spark, d, 3, I=2, theta_fixed=9).patterns.select("text", "sup")


def threshold_adaptive(spark, d):
    counts = pair_support("cumulative", I)[0](spark, d)
    rows = [(m, float(budget.adaptive_threshold(counts, "sup", m))) for m in (100, 1000, 5000, 20000, 10**9)]
    return spark.createDataFrame(rows, "m long, theta double")


def level_budgets(spark, d):
    s = seq(spark, d)
    w, f1 = windows.cardinality(windows.postings(s, L)), s.select("sym").distinct().count()
    rows = [(i, budget.level_budget(i, 5, K, 50_000, w, f1)) for i in range(2, 6)]
    return spark.createDataFrame(rows, "level int, budget long")


def engine_sql(spark, d):
    events(spark, d).createOrReplaceTempView("events")
    return shown(spark.sql(sqlgen.mining_sql(SPARK_SEQ_SQL, 3, K, L, DELTA, I, dialect="spark", M=M)))


def engine_bitmap(spark, d):
    return bitmap.support(bitmap.pairs(seq(spark, d), L, DELTA, 2), "s1", "s2", "g1").filter("sup >= 2").select("s1", "s2", (F.col("g1") * 2).alias("gap"), "sup")


def engine_bitmap_triples(spark, d):
    """Triples of kinds of events."""
    kinds, _ = sequence.encode(events(spark, d), "event_type")
    return bitmap.triples(sequence.discretize(kinds, "sym", "ts", WIDTH), 4, 3, 2)


def _kept_pairs(spark, d) -> DataFrame:
    found = mine.top_patterns(seq(spark, d), 3, K, L, DELTA, I, M=M)
    return found.levels[0].unionByName(found.patterns.select(F.col("text"), "ev", "gap", "span", "sup").withColumn("pid", F.row_number().over(Window.orderBy("text")).cast("long") + 10**6).drop("text"))


def forest_nodes(spark, d):
    return forest.build(_kept_pairs(spark, d)).groupBy("depth").agg(F.count("*").alias("nodes"), F.count_if("leaf").alias("leaves"), F.sum("rel").alias("rel_sum"))


def forest_saving(spark, d):
    return forest.space_reduction(_kept_pairs(spark, d)).select("flat", "shared", F.round("saving", 6).alias("saving"))


def forest_paths(spark, d):
    found = mine.top_patterns(tables.toy(spark), 3, 1000, 4, 3, 2).patterns.withColumn("pid", F.xxhash64("text"))
    back = forest.paths(forest.build(found))
    return back.select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"))


def composition_merge(spark, d):
    merged = metrics.merge_compositions(mined(spark, d, 3, M=M).patterns)
    return merged.select(F.array_join(F.transform("events", lambda x: x.cast("string")), ",").alias("events"), F.round("freq", 6).alias("freq"), "sup", F.size("gaps").alias("gaps"))


def occurrences_exact(spark, d):
    return patterns.occurrences(seq(spark, d), [1, 2], [1])


def relaxations(mode: str):
    """Relaxed gaps of each user's runs of three events, in bins from the first one, with how often they come."""

    def run(spark, d):
        own = Window.partitionBy("user_id").orderBy("t", "event_id")
        e = events(spark, d).select("user_id", "event_id", sequence.bin_of(F.col("ts"), WIDTH).alias("t"))
        e = e.select("t", F.lead("t", 1).over(own).alias("t2"), F.lead("t", 2).over(own).alias("t3")).filter("t3 is not null")
        rows = e.select(F.array(F.lit(0).cast("long"), F.col("t2") - F.col("t"), F.col("t3") - F.col("t")).alias("times")).groupBy("times").agg(F.count("*").alias("n"))
        out = patterns.relaxations(rows, 2, mode).withColumn("fits", patterns.matches(F.col("gap"), F.col("times"), 2, mode))
        text = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",")
        return out.select(text("times").alias("times"), text("gap").alias("gap"), "fits", "n")

    base, before = ("0", "g1") if mode == "cumulative" else ("o1", "0")
    sql = f"""
WITH e AS (SELECT epoch_us(ts) // {WIDTH} AS t, lead(epoch_us(ts) // {WIDTH}, 1) OVER w AS t2, lead(epoch_us(ts) // {WIDTH}, 2) OVER w AS t3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY epoch_us(ts) // {WIDTH}, event_id)),
o AS (SELECT t2 - t AS o1, t3 - t AS o2, count(*) AS n FROM e WHERE t3 IS NOT NULL GROUP BY 1, 2),
a AS (SELECT o1, o2, n, o1 // 2 * 2 + x.d AS g1 FROM o CROSS JOIN (VALUES (0), (2)) x(d)),
b AS (SELECT o1, o2, n, g1, (o2 - {base}) // 2 * 2 + x.d - {before} AS g2 FROM a CROSS JOIN (VALUES (0), (2)) x(d))
SELECT '0,' || o1 || ',' || o2 AS times, g1 || ',' || g2 AS gap, o1 >= g1 - 2 AND o1 < g1 + 2 AND o2 - {base} >= g2 + {before} - 2 AND o2 - {base} < g2 + {before} + 2 AS fits, n FROM b WHERE g2 >= 0
"""
    return run, sql


def candidates_join(spark, d):
    pairs = mine.top_patterns(seq(spark, d), 3, K, L, DELTA, I, M=M).levels[0]
    return mine.candidates(pairs).agg(F.count("*").alias("candidates"), F.sum(F.aggregate("gap", F.lit(0).cast("long"), lambda a, g: a + g)).alias("gap_sum"))


#: Triples in bins of one, written out by hand: an event follows another by o bins at gap o or o + 1. The conditions are on p (pairs) and c (triples).
BY_HAND = """
WITH {head},
near AS (SELECT DISTINCT a.t, a.sym AS s1, b.sym AS s2, b.t - a.t + x.e AS g FROM seq a JOIN seq b ON b.sym <> a.sym AND b.t BETWEEN a.t AND a.t + 11 CROSS JOIN (VALUES (0), (1)) x(e) WHERE b.t - a.t + x.e <= 11),
pairs AS (SELECT s1, s2, g, count(*) AS sup FROM near GROUP BY ALL),
p AS (SELECT pairs.*, sup - (e1.n * 1.0E0 / n.t * (e2.n * 1.0E0 / n.t)) * n.t AS leverage FROM pairs JOIN (SELECT sym, sup AS n FROM es) e1 ON e1.sym = s1 JOIN (SELECT sym, sup AS n FROM es) e2 ON e2.sym = s2 CROSS JOIN n),
good AS (SELECT s1, s2, g FROM p WHERE {two}),
wide AS (SELECT DISTINCT near.t, near.s1, near.s2, z.sym AS s3, near.g AS g1, z.t - near.t + x.e - near.g AS g2 FROM near SEMI JOIN good USING (s1, s2, g) JOIN seq z ON z.t BETWEEN near.t AND near.t + 11 AND z.sym <> near.s1 AND z.sym <> near.s2 CROSS JOIN (VALUES (0), (1)) x(e) WHERE z.t - near.t + x.e - near.g BETWEEN 0 AND 11),
triples AS (SELECT s1, s2, s3, g1, g2, count(*) AS sup FROM wide WHERE (s2, s3, g2) IN (SELECT (s1, s2, g) FROM good) GROUP BY ALL),
c AS (SELECT triples.*, (e1.n * 1.0E0 / n.t * (e2.n * 1.0E0 / n.t) * (e3.n * 1.0E0 / n.t)) * n.t AS exp FROM triples JOIN (SELECT sym, sup AS n FROM es) e1 ON e1.sym = s1 JOIN (SELECT sym, sup AS n FROM es) e2 ON e2.sym = s2 JOIN (SELECT sym, sup AS n FROM es) e3 ON e3.sym = s3 CROSS JOIN n)
SELECT s1 || ',' || s2 || ',' || s3 || '|' || g1 || ',' || g2 AS text, sup, round(exp, 6) AS exp, round(sup - exp, 6) AS leverage FROM c WHERE {three} ORDER BY sup - c.exp DESC, sup DESC, text LIMIT {k}
"""


def by_hand(two: str, three: str) -> str:
    return BY_HAND.format(head=_HEAD, two=two, three=three, k=K)


def closed_patterns(spark, d):
    found = mine.top_patterns(tables.toy(spark), 3, 1000, 4, 3, 1, match="exact")
    rows = found.levels[0].select("ev", "gap", "sup").unionByName(found.patterns.select("ev", "gap", "sup"))
    return patterns.closed(rows).select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"), "sup")


def maximal_patterns(spark, d):
    found = mine.top_patterns(tables.toy(spark), 3, 1000, 4, 3, 1, match="exact")
    rows = found.levels[0].select("ev", "gap", "sup").unionByName(found.patterns.select("ev", "gap", "sup"))
    return patterns.maximal(rows).select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"), "sup")


def per_gap_toy(spark, d):
    return mine.top_patterns(tables.toy(spark), 3, 1000, 4, 3, 2, match="per_gap").patterns.select("text", "sup")


def brute_force(spark, d):
    rows = plain.enumerate_patterns(seq(spark, d), 2, L, DELTA, 2)
    return rows.filter("sup >= 2").select(mine.pattern_text(F.col("ev"), F.col("gap")).alias("text"), "sup")


def mine_stats(spark, d):
    found = mined(spark, d, 4, M=M)
    return spark.createDataFrame([(s["level"], s["budget"], s["theta"], s["candidates"], s["kept"], s["posting_rows"]) for s in found.stats], "level int, budget long, theta double, candidates long, kept long, posting_rows long")


KINDS_SQL = f"WITH kinds AS (SELECT event_type, CAST(row_number() OVER (ORDER BY event_type) - 1 AS INTEGER) AS sym FROM (SELECT DISTINCT event_type FROM events WHERE event_type IS NOT NULL)), seq AS (SELECT DISTINCT sym, epoch_us(ts) // {WIDTH} AS t FROM events JOIN kinds USING (event_type))"
_EXACT_TOY = "WITH seq AS (" + TOY_SQL + "), " + ", ".join(sqlgen.mining_ctes(3, 4, 3, 1, dialect="duckdb", match="exact"))
_TOY_TEXT = "SELECT s1 || ',' || s2 || '|' || g1 AS text, sup, s1, s2, NULL AS s3, g1, NULL AS g2 FROM k2 UNION ALL SELECT s1 || ',' || s2 || ',' || s3 || '|' || g1 || ',' || g2, sup, s1, s2, s3, g1, g2 FROM c3"
_FOREST = ctes(3, budgets={2: f"({M} - (SELECT count(*) FROM (SELECT DISTINCT sym, off FROM w) z) - greatest((SELECT count(*) FROM es), {K}))"})
_TOP3 = sqlgen.result_sql(3, I, K)
_KEPT = f"{_FOREST}, top AS (SELECT text FROM ({_TOP3}) r), parts AS (SELECT string_split(split_part(text, '|', 1), ',') AS e, string_split(split_part(text, '|', 2), ',') AS g FROM top), nodes AS (SELECT DISTINCT 1 AS depth, s1::VARCHAR AS path, 0 AS rel FROM k2 UNION SELECT 1, e[1], 0 FROM parts UNION SELECT 2, s1 || '/' || s2 || '@' || g1, g1 FROM k2 UNION SELECT 2, e[1] || '/' || e[2] || '@' || g[1], g[1]::BIGINT FROM parts UNION SELECT 3, e[1] || '/' || e[2] || '@' || g[1] || '/' || e[3] || '@' || (g[1]::BIGINT + g[2]::BIGINT), g[1]::BIGINT + g[2]::BIGINT FROM parts)"
_INSIDE = "((b.s1 = a.s1 AND b.s2 = a.s2 AND b.g1 = a.g1) OR (b.s2 = a.s1 AND b.s3 = a.s2 AND b.g2 = a.g1))"

PAIRS = {
    "bin_events": (bin_events, f"SELECT DISTINCT sym, t FROM ({SEQ_SQL}) s"),
    "symbol_dictionary": (symbol_dictionary, "SELECT row_number() OVER (ORDER BY label) - 1 AS sym, label FROM (SELECT DISTINCT event_type AS label FROM events)"),
    "top_symbols": (top_symbols, f"WITH {_HEAD} SELECT sym, t FROM seq WHERE sym IN (SELECT sym FROM es ORDER BY sup DESC, sym LIMIT 10)"),
    "top_entities": (top_entities, "SELECT l_orderkey, l_linenumber, l_suppkey FROM lineitem WHERE l_suppkey IN (SELECT l_suppkey FROM lineitem GROUP BY 1 ORDER BY avg(l_quantity) DESC, 1 LIMIT 5)"),
    "period_slice": (period_slice, "SELECT event_id, user_id FROM events WHERE ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-06 12:00:00'"),
    "busiest_day": (busiest_day, "SELECT event_id, event_type FROM events WHERE date_trunc('day', ts) = (SELECT date_trunc('day', ts) FROM events GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1)"),
    "span": (span, f"WITH {_HEAD} SELECT t AS span FROM n"),
    "grouped_sequences": (grouped_sequences, f"WITH s AS (SELECT DISTINCT event_type AS grp, CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym, epoch_us(ts) // 3600000000 AS t FROM events), e AS (SELECT grp, min(t) AS lo, max(t) AS hi FROM s GROUP BY grp), o AS (SELECT grp, lo, CAST(coalesce(sum(hi - lo + 1 + {L}) OVER (ORDER BY grp ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start FROM e) SELECT sym, t - lo + start AS t FROM s JOIN o USING (grp)"),
    "windows_postings": (windows_postings, ctes(2) + " SELECT sym, off, count(*) AS wids, min(wid) AS first_wid, max(wid) AS last_wid FROM w GROUP BY 1, 2"),
    "window_content": (window_content, ctes(2) + " SELECT wid, string_agg(sym || '@' || off, ' ' ORDER BY off, sym) AS content FROM w GROUP BY wid"),
    "start_postings": (start_postings, f"WITH {_HEAD} SELECT t AS wid, sym FROM seq"),
    "posting_cardinality": (posting_cardinality, ctes(2) + " SELECT count(*) AS w FROM (SELECT DISTINCT sym, off FROM w) z"),
    "postings_complete_edge": (complete_edge, ctes(2) + f" SELECT off, count(*) AS n FROM w WHERE wid <= (SELECT max(t) FROM seq) - {L} + 1 GROUP BY off"),
    "postings_closed_span": (closed_span, f"WITH {_HEAD}, {sqlgen.windows_sql(L + 1, 'duckdb')} SELECT off, count(*) AS n FROM w GROUP BY off"),
    "event_support": (event_support, f"WITH {_HEAD} SELECT * FROM es"),
    "expected_support": (expected_support, f"WITH {_HEAD} SELECT a.sym AS s1, b.sym AS s2, round(n.t * ((a.sup / n.t::DOUBLE) * (b.sup / n.t::DOUBLE)), 6) AS exp FROM es a JOIN es b ON a.sym < b.sym CROSS JOIN n"),
    "pair_support_exact": pair_support("exact", 1),
    "pair_support_relaxed": pair_support("cumulative", 2),
    "pair_support_disjoint": pair_support("disjoint", 2),
    "leverage_top": top_by("leverage"),
    "lift_top": top_by("lift"),
    "support_top": top_by("support"),
    "triples_relaxed": (triples_relaxed, "SELECT text, sup FROM (" + sqlgen.mining_sql(SEQ_SQL, 3, K, L, DELTA, 2, dialect="duckdb", theta_fixed=9) + ") r"),
    "threshold_adaptive": (threshold_adaptive, ctes(2) + " SELECT m, CAST(coalesce((SELECT max(sup) + 1 FROM (SELECT sup, sum(count(*)) OVER (ORDER BY sup DESC) AS above FROM c2 GROUP BY sup) h WHERE above > m), 2) AS DOUBLE) AS theta FROM (VALUES (100), (1000), (5000), (20000), (1000000000)) v(m)"),
    "level_budgets": (level_budgets, ctes(2) + f", f AS (SELECT (SELECT count(*) FROM (SELECT DISTINCT sym, off FROM w) z) AS w, (SELECT count(*) FROM es) AS f1) SELECT level, CAST(CASE WHEN level = 5 THEN {K} WHEN level = 4 THEN 50000 - w - greatest(f1, {K}) ELSE (50000 - w) // 2 END AS BIGINT) AS budget FROM f, range(2, 6) r(level)"),
    "mine_pairs_events": miner(2),
    "mine_triples_events": miner(3, M=M),
    "mine_quads_events": miner(4, M=M),
    "mine_fixed_theta": (miner(3, theta_fixed=7)[0], by_hand("sup >= 7", "sup >= 7")),
    "mine_triples_by_hand": (miner(3, theta0=6)[0], by_hand("sup >= 6", "sup >= 6")),
    "mine_leverage_threshold": (miner(3, theta0=5, freq="leverage")[0], by_hand("leverage >= 5", "sup - exp >= 5")),
    "mine_keep_best": (lambda spark, d: shown(mined(spark, d, 3, M=M, tie="keep_best").patterns), None),
    "mine_literal_cap": (lambda spark, d: shown(mined(spark, d, 3, M=M, cap="literal").patterns), None),
    "mine_disjoint": miner(3, M=M, match="disjoint", I=2),
    "mine_exact": miner(3, M=M, match="exact"),
    "engine_sql": (engine_sql, shown_sql(sqlgen.mining_sql(SEQ_SQL, 3, K, L, DELTA, I, dialect="duckdb", M=M))),
    "engine_bitmap": (engine_bitmap, pair_support("cumulative", 2)[1]),
    "engine_bitmap_triples": (engine_bitmap_triples, KINDS_SQL + ", " + ", ".join(sqlgen.mining_ctes(3, 4, 3, 2, dialect="duckdb")) + " SELECT s1, s2, s3, g1, g2, CAST(sup AS BIGINT) AS sup FROM c3"),
    "forest_nodes": (forest_nodes, f"{_KEPT}, lv AS (SELECT 2 AS depth, count(*) AS n FROM k2 UNION ALL SELECT 3, count(*) FROM top) SELECT depth, count(*) AS nodes, CAST(coalesce((SELECT n FROM lv WHERE lv.depth = nodes.depth), 0) AS BIGINT) AS leaves, CAST(sum(rel) AS BIGINT) AS rel_sum FROM nodes GROUP BY depth"),
    "forest_saving": (forest_saving, f"{_KEPT}, f AS (SELECT CAST(2 * (SELECT count(*) FROM k2) + 3 * (SELECT count(*) FROM top) AS BIGINT) AS flat, (SELECT count(*) FROM nodes) AS shared) SELECT flat, shared, round(100 * (1 - shared / flat::DOUBLE), 6) AS saving FROM f"),
    "forest_paths": (forest_paths, "SELECT text FROM (" + sqlgen.mining_sql(TOY_SQL, 3, 1000, 4, 3, 2, dialect="duckdb") + ") r"),
    "composition_merge": (composition_merge, "SELECT events, round(max(freq), 6) AS freq, CAST(sum(sup) AS BIGINT) AS sup, CAST(count(DISTINCT gap) AS INTEGER) AS gaps FROM (SELECT *, array_to_string(list_transform(list_sort(list_transform(string_split(split_part(text, '|', 1), ','), lambda x: x::INTEGER)), lambda x: x::VARCHAR), ',') AS events, split_part(text, '|', 2) AS gap FROM (" + sqlgen.mining_sql(SEQ_SQL, 3, K, L, DELTA, I, dialect="duckdb", M=M) + ") r0) r GROUP BY events"),
    "occurrences_exact": (occurrences_exact, f"WITH {_HEAD} SELECT a.t AS t1, b.t AS t2 FROM seq a JOIN seq b ON b.t = a.t + 1 WHERE a.sym = 1 AND b.sym = 2"),
    "relaxations_cumulative": relaxations("cumulative"),
    "relaxations_per_gap": relaxations("per_gap"),
    "candidates_join": (candidates_join, f"{_FOREST} SELECT count(*) AS candidates, CAST(sum(p.g1 + q.g1) AS BIGINT) AS gap_sum FROM k2 p JOIN k2 q ON p.s2 = q.s1 AND q.s2 <> p.s1 AND q.s2 <> p.s2"),
    "closed_patterns": (closed_patterns, f"{_EXACT_TOY}, a AS ({_TOY_TEXT}) SELECT text, sup FROM a WHERE NOT EXISTS (SELECT 1 FROM a b WHERE b.s3 IS NOT NULL AND a.s3 IS NULL AND b.sup = a.sup AND {_INSIDE})"),
    "maximal_patterns": (maximal_patterns, f"{_EXACT_TOY}, a AS ({_TOY_TEXT}) SELECT text, sup FROM a WHERE NOT EXISTS (SELECT 1 FROM a b WHERE b.s3 IS NOT NULL AND a.s3 IS NULL AND {_INSIDE})"),
    "mine_toy_per_gap": (per_gap_toy, None),
    "brute_force": (brute_force, f"WITH seq AS (SELECT DISTINCT sym, t FROM ({SEQ_SQL}) s0), " + ", ".join(sqlgen.mining_ctes(2, L, DELTA, 2, dialect="duckdb")) + " SELECT s1 || ',' || s2 || '|' || (g1 * 2) AS text, sup FROM c2"),
    "mine_stats": (mine_stats, None),
} | {f"mine_toy_{m}_{l}_{i}_{dl}": toy_miner(l, i, dl, match=m) for m in ("cumulative", "disjoint", "exact") for l, i, dl in ((2, 2, 3), (3, 2, 3), (4, 1, 2)) if not (m == "exact" and i == 2 or m != "cumulative" and l == 4)} | {f"mine_toy_{m}_3_1_3": toy_miner(3, 1, 3, match=m) for m in ("disjoint", "exact")} | {"mine_toy_no_suffix": toy_miner(3, 2, 3, suffix_check=False)}

QUERIES = {name: run for name, (run, _) in PAIRS.items()}
ORACLES = {name: sql for name, (_, sql) in PAIRS.items() if sql}
