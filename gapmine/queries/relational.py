"""Relational operators around the miner, one query each."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import bitmap, joins, sequence, windows
from ..sources.tables import table
from . import mining


def t(name: str):
    return lambda spark, d: table(spark, d, name)


ev, li, orders, cust, supp, part, nation, region, docs, labels = (t(n) for n in ("events", "lineitem", "orders", "customer", "supplier", "part", "nation", "region", "documents", "labels"))


def us():
    return sequence.micros(F.col("ts"))


def sql(text: str, *names: str):
    """A query in Spark SQL over views of the tables."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        for name in names:
            table(spark, d, name).createOrReplaceTempView(name)
        return spark.sql(text)

    return run


def op_project(s, d):
    return ev(s, d).select("event_id", sequence.bin_of(F.col("ts"), 900_000_000).alias("bin"), F.upper("event_type").alias("label"), F.when(F.col("value") >= 50, "high").when(F.col("value") >= 10, "mid").otherwise("low").alias("band"), F.col("value").cast("int").alias("whole"))


def op_filter(s, d):
    return ev(s, d).filter(((F.col("event_type") == "purchase") & F.col("value").between(50, 80) | F.col("event_type").isin("error", "view") & (F.col("user_id") < 5)) & F.col("props").like('{"k"%') & F.col("props").rlike("[0-9]") & ~F.col("user_id").eqNullSafe(F.lit(None)) & F.col("ts").isNotNull()).select("event_id")


def op_distinct(s, d):
    return mining.symbols(ev(s, d)).select("sym", sequence.bin_of(F.col("ts"), 3_600_000_000).alias("bin"), "user_id").dropDuplicates(["sym", "bin"]).select("sym", "bin")


def joined(hint: str):
    def run(s, d):
        right = orders(s, d).select("o_orderkey", "o_orderstatus") if hint != "shuffle_hash" else part(s, d).select("p_partkey", "p_brand")
        key = ("l_orderkey", "o_orderkey", "o_orderstatus") if hint != "shuffle_hash" else ("l_partkey", "p_partkey", "p_brand")
        return li(s, d).join(right.hint(hint), F.col(key[0]) == F.col(key[1])).groupBy(key[2]).agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))

    return run


def join_broadcast(s, d):
    n, r = nation(s, d), region(s, d)
    return cust(s, d).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("customers"))


def outer(how: str):
    def run(s, d):
        a, b = docs(s, d).select("doc_id", "lang"), labels(s, d).filter("quality = 1").select(F.col("doc_id").alias("labelled"), "toxic")
        return a.filter("lang is not null").join(b, F.col("doc_id") == F.col("labelled"), how).select("doc_id", "labelled", "toxic")

    return run, f"SELECT a.doc_id, b.doc_id AS labelled, b.toxic FROM (SELECT doc_id FROM documents WHERE lang IS NOT NULL) a {how.upper()} JOIN (SELECT doc_id, toxic FROM labels WHERE quality = 1) b ON a.doc_id = b.doc_id"


def join_semi(s, d):
    return supp(s, d).join(li(s, d).filter("l_quantity > 49"), F.col("s_suppkey") == F.col("l_suppkey"), "left_semi").select("s_suppkey", "s_name")


def join_anti(s, d):
    return cust(s, d).join(orders(s, d).filter("o_totalprice > 200000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


def join_theta(s, d):
    a, b = nation(s, d).alias("a"), nation(s, d).alias("b")
    return a.join(b, (F.col("a.n_regionkey") < F.col("b.n_regionkey")) & (F.col("a.n_name") < F.col("b.n_name"))).select(F.col("a.n_name").alias("first"), F.col("b.n_name").alias("second"))


def join_range(s, d):
    e = ev(s, d).withColumn("us", us())
    errors = e.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("us").alias("error_us"))
    return joins.range_join(errors, e.select("event_id", "us"), "error_us", "us", 0, 600_000_000).filter("event_id <> error_id").select("error_id", "event_id")


def join_interval(s, d):
    e = ev(s, d).withColumn("us", us())
    spans = e.groupBy("user_id", F.floor(F.col("us") / 86_400_000_000).alias("day")).agg(F.min("us").alias("a"), F.max("us").alias("b"))
    x, y = spans.select(F.col("user_id").alias("u"), F.col("day").alias("u_day"), F.col("a").alias("ua"), F.col("b").alias("ub")), spans.select(F.col("user_id").alias("v"), F.col("day").alias("v_day"), F.col("a").alias("va"), F.col("b").alias("vb"))
    return joins.interval_join(x, y, "ua", "ub", "va", "vb", 21_600_000_000).filter("u < v").groupBy("u").agg(F.count("*").alias("overlaps"))


def join_asof(s, d):
    e = ev(s, d).withColumn("us", us()).select("event_id", "user_id", "us", "event_type", "value")
    out = joins.asof_join(e.filter("event_type = 'purchase'"), e.filter("event_type <> 'purchase'"), "user_id", "us", "value", "event_id")
    return out.select("event_id", "last_value")


def join_cross(s, d):
    return region(s, d).select("r_name").crossJoin(cust(s, d).select("c_mktsegment").distinct())


def join_self_overlap(s, d):
    p = mining.seq(s, d)
    two = p.alias("a").join(p.alias("b"), F.col("b.t") == F.col("a.t") + 1).select(F.array(F.col("a.sym"), F.col("b.sym")).alias("e")).distinct()
    x, y = two.select(F.col("e").alias("p")), two.select(F.col("e").alias("q"))
    return x.join(y, F.slice("p", 2, 1) == F.slice("q", 1, 1)).filter(F.element_at("p", 1) != F.element_at("q", 2)).select(F.element_at("p", 1).alias("s1"), F.element_at("p", 2).alias("s2"), F.element_at("q", 2).alias("s3"))


def join_lateral(s, d):
    e = ev(s, d)
    users = e.select("user_id").distinct().alias("u")
    last = e.alias("e").filter(F.col("e.user_id") == F.col("u.user_id").outer()).orderBy(F.desc("e.event_id")).limit(2).select(F.col("e.event_id").alias("event_id"))
    return users.lateralJoin(last).select(F.col("u.user_id").alias("user_id"), "event_id")


def agg_basic(s, d):
    return ev(s, d).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("lo"), F.max("value").alias("hi"), F.round(F.stddev_samp("value"), 6).alias("sd"))


def agg_distinct(s, d):
    return mining.symbols(ev(s, d)).groupBy("event_type").agg(F.countDistinct("sym").alias("symbols"), F.countDistinct("user_id").alias("users"), F.countDistinct("sym", "user_id").alias("both"))


def agg_filter(s, d):
    return ev(s, d).groupBy("user_id").agg(F.count_if(F.col("event_type") == "purchase").alias("purchases"), F.round(F.sum(F.when(F.col("value") > 50, F.col("value"))), 4).alias("high"))


def agg_collect(s, d):
    rows = mining.symbols(ev(s, d)).groupBy(F.floor(us() / 3_600_000_000).cast("long").alias("hour")).agg(F.sort_array(F.collect_set("sym")).alias("x"))
    return rows.select("hour", F.array_join(F.transform("x", lambda v: v.cast("string")), ",").alias("symbols"))


def agg_argmax(s, d):
    per = ev(s, d).groupBy("event_type", F.hour("ts").alias("h")).agg(F.count("*").alias("n"))
    return per.groupBy("event_type").agg(F.max_by("h", F.struct("n", -F.col("h"))).alias("busiest"), F.max("n").alias("n"))


def agg_approx(s, d):
    e = mining.symbols(ev(s, d))
    return e.agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5, 1000).alias("median"), F.hll_sketch_estimate(F.hll_sketch_agg("sym")).alias("hll"))


def agg_percentile(s, d):
    return li(s, d).groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", 0.95), 4).alias("p95"), F.round(F.median("l_quantity"), 4).alias("median"))


def agg_regression(s, d):
    return li(s, d).groupBy("l_linestatus").agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 5).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 8).alias("corr"), F.round(F.covar_samp("l_extendedprice", "l_quantity"), 2).alias("covar"))


def agg_bitmap(s, d):
    return bitmap.support(bitmap.bits_of(windows.starts(mining.seq(s, d), mining.L), "sym"), "sym")


def grouped(kind: str):
    def run(s, d):
        c = cust(s, d).join(nation(s, d), F.col("c_nationkey") == F.col("n_nationkey")).join(region(s, d), F.col("n_regionkey") == F.col("r_regionkey"))
        if kind == "sets":
            g = c.groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment")
        else:
            g = getattr(c, kind)("r_name", "c_mktsegment")
        return g.agg(F.count("*").alias("n"), F.round(F.sum("c_acctbal"), 2).alias("balance"), F.grouping_id().cast("int").alias("gid"))

    clause = {"rollup": "ROLLUP (r_name, c_mktsegment)", "cube": "CUBE (r_name, c_mktsegment)", "sets": "GROUPING SETS ((r_name), (c_mktsegment), ())"}[kind]
    return run, f"SELECT r_name, c_mktsegment, count(*) AS n, round(sum(c_acctbal), 2) AS balance, CAST(grouping_id(r_name, c_mktsegment) AS INTEGER) AS gid FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY {clause}"


def agg_pivot(s, d):
    return ev(s, d).groupBy(F.weekday("ts").alias("weekday")).pivot("event_type", ["click", "error", "view"]).agg(F.count("event_id"))


def agg_unpivot(s, d):
    wide = orders(s, d).groupBy("o_orderstatus").agg(F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"))
    return wide.unpivot(["o_orderstatus"], ["lo", "hi"], "what", "price")


def agg_having(s, d):
    return mining.seq(s, d).groupBy("sym").agg(F.count("*").alias("sup")).filter("sup >= 100")


def win_ranking(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return orders(s, d).select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 8).alias("pr"), F.round(F.cume_dist().over(w), 8).alias("cd"), F.ntile(3).over(w).alias("nt"))


def win_analytic(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return ev(s, d).withColumn("us", us()).select("event_id", (F.col("us") - F.lag("us").over(w)).alias("gap"), F.lead("event_type").over(w).alias("next"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"))


def win_rows(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return ev(s, d).select("event_id", F.round(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"), F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"))


def win_range(s, d):
    day = F.datediff(F.col("l_shipdate"), F.lit("1990-01-01").cast("date"))
    per = li(s, d).groupBy("l_suppkey", day.cast("long").alias("day")).agg(F.sum("l_quantity").alias("q"))
    return sequence.rolling_sum(per, "l_suppkey", "day", "q", 3).select("l_suppkey", "day", F.round("rolled", 4).alias("rolled"))


def sort_multi(s, d):
    return docs(s, d).select("doc_id", F.when(F.col("doc_id") % 7 == 0, F.lit(None)).otherwise(F.col("lang")).alias("lang")).orderBy(F.col("lang").desc_nulls_first(), F.col("doc_id").asc()).limit(150)


def topk_global(s, d):
    return mining.pair_support("cumulative", 2)[0](s, d).orderBy(F.desc("sup"), "s1", "s2", "gap").limit(10)


def topk_group(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return cust(s, d).withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("c_nationkey", "c_custkey", "rn")


def limit_offset(s, d):
    return orders(s, d).orderBy("o_orderkey").offset(20).limit(30).select("o_orderkey")


def sample_rows(s, d):
    return li(s, d).sampleBy("l_returnflag", {"A": 0.1, "N": 0.05, "R": 0.1}, seed=3).groupBy("l_returnflag").agg(F.count("*").alias("n"))


def sets(kind: str):
    def run(s, d):
        b = mining.symbols(ev(s, d)).select("sym", sequence.bin_of(F.col("ts"), 86_400_000_000).alias("day"))
        one, two = b.filter("sym < 10").select("day"), b.filter("sym between 5 and 12").select("day")
        return {"union": lambda: one.unionByName(two).distinct(), "union_all": lambda: one.unionByName(two), "intersect": lambda: one.intersect(two), "intersect_all": lambda: one.intersectAll(two), "except": lambda: one.subtract(two.filter("day % 2 = 0")), "except_all": lambda: one.exceptAll(two)}[kind]()

    word = kind.upper().replace("_", " ")
    extra = " AND day % 2 = 0" if kind == "except" else ""
    return run, f"WITH b AS (SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym, epoch_us(ts) // 86400000000 AS day FROM events) SELECT day FROM b WHERE sym < 10 {word} SELECT day FROM b WHERE sym BETWEEN 5 AND 12{extra}"


SUB_SCALAR = "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.8 FROM orders)"
SUB_EXISTS = "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)"
SUB_IN = "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1) AND s_suppkey NOT IN (SELECT l_suppkey FROM lineitem WHERE l_quantity > 49.5 AND l_discount > 0.085 AND l_tax > 0.065)"
CTE = "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS s FROM orders GROUP BY o_custkey), top AS (SELECT * FROM big WHERE s > 500000) SELECT o_custkey, round(s, 2) AS s FROM top"
RECURSIVE = "WITH RECURSIVE leaf AS (SELECT 16 + user_id % 16 AS node, count(*) AS n, max(event_id) AS last_event FROM events GROUP BY 1), p(node, depth, n, last_event) AS (SELECT node, 5, n, last_event FROM leaf UNION ALL SELECT CAST((p.node - p.node % 2) / 2 AS BIGINT), p.depth - 1, p.n, p.last_event FROM p WHERE p.depth > 1) SELECT CAST(node AS BIGINT) AS node, depth, CAST(sum(n) AS BIGINT) AS events, max(last_event) AS last_event FROM p GROUP BY 1, 2"


VALUES = "SELECT w.weight, count(*) AS n, CAST(sum(e.user_id) AS BIGINT) AS users, max(e.event_id) AS last_event FROM events e JOIN (VALUES ('view', 1), ('click', 2), ('purchase', 5), ('error', 0)) w(event_type, weight) ON e.event_type = w.event_type GROUP BY w.weight"


def values_inline(s, d):
    """Weights given in place, joined to the events."""
    return sql(VALUES, "events")(s, d)


def explode_rows(s, d):
    """Entries of all vectors, by place."""
    p = table(s, d, "embeddings").select(F.col("vec_id").alias("pid"), F.posexplode("embedding").alias("pos", "x"))
    return p.select("pid", "pos", F.col("x").cast("double").alias("x"))


PAIRS = {
    "op_project": (op_project, "SELECT event_id, epoch_us(ts) // 900000000 AS bin, upper(event_type) AS label, CASE WHEN value >= 50 THEN 'high' WHEN value >= 10 THEN 'mid' ELSE 'low' END AS band, CAST(trunc(value) AS INTEGER) AS whole FROM events"),
    "op_filter": (op_filter, "SELECT event_id FROM events WHERE (event_type = 'purchase' AND value BETWEEN 50 AND 80 OR event_type IN ('error', 'view') AND user_id < 5) AND props LIKE '{\"k\"%' AND regexp_matches(props, '[0-9]') AND user_id IS DISTINCT FROM NULL AND ts IS NOT NULL"),
    "op_distinct": (op_distinct, "SELECT DISTINCT CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym, epoch_us(ts) // 3600000000 AS bin FROM events"),
    "join_inner_smj": (joined("merge"), "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"),
    "join_inner_hash": (joined("shuffle_hash"), "SELECT p_brand, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"),
    "join_broadcast": (join_broadcast, "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2"),
    "join_left": outer("left"), "join_right": outer("right"), "join_full": outer("full"),
    "join_semi": (join_semi, "SELECT s_suppkey, s_name FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_quantity > 49)"),
    "join_anti": (join_anti, "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000)"),
    "join_theta": (join_theta, "SELECT a.n_name AS first, b.n_name AS second FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey AND a.n_name < b.n_name"),
    "join_range": (join_range, "SELECT a.event_id AS error_id, b.event_id FROM events a JOIN events b ON a.event_type = 'error' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.event_id <> b.event_id"),
    "join_interval": (join_interval, "WITH s AS (SELECT user_id, epoch_us(ts) // 86400000000 AS day, min(ts) AS a, max(ts) AS b FROM events GROUP BY 1, 2) SELECT x.user_id AS u, count(*) AS overlaps FROM s x JOIN s y ON x.user_id < y.user_id AND x.a <= y.b AND y.a <= x.b GROUP BY 1"),
    "join_asof": (join_asof, "SELECT a.event_id, (SELECT max_by(b.value, (b.ts, b.event_id)) FROM events b WHERE b.user_id = a.user_id AND b.event_type <> 'purchase' AND (b.ts, b.event_id) < (a.ts, a.event_id)) AS last_value FROM events a WHERE a.event_type = 'purchase'"),
    "join_cross": (join_cross, "SELECT r_name, c_mktsegment FROM region CROSS JOIN (SELECT DISTINCT c_mktsegment FROM customer)"),
    "join_self_overlap": (join_self_overlap, f"WITH p AS (SELECT DISTINCT sym, t FROM ({mining.SEQ_SQL}) s), e AS (SELECT DISTINCT a.sym AS x, b.sym AS y FROM p a JOIN p b ON b.t = a.t + 1) SELECT a.x AS s1, a.y AS s2, b.y AS s3 FROM e a JOIN e b ON a.y = b.x AND a.x <> b.y"),
    "join_lateral": (join_lateral, "SELECT user_id, event_id FROM events QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY event_id DESC) <= 2"),
    "agg_basic": (agg_basic, "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, min(value) AS lo, max(value) AS hi, round(stddev_samp(value), 6) AS sd FROM events GROUP BY 1"),
    "agg_distinct": (agg_distinct, "SELECT event_type, count(DISTINCT json_extract_string(props, '$.k')) AS symbols, count(DISTINCT user_id) AS users, count(DISTINCT (json_extract_string(props, '$.k'), user_id)) AS both FROM events GROUP BY 1"),
    "agg_filter": (agg_filter, "SELECT user_id, count(*) FILTER (event_type = 'purchase') AS purchases, round(sum(value) FILTER (value > 50), 4) AS high FROM events GROUP BY 1"),
    "agg_collect": (agg_collect, "SELECT hour, string_agg(sym, ',' ORDER BY sym) AS symbols FROM (SELECT DISTINCT epoch_us(ts) // 3600000000 AS hour, CAST(json_extract_string(props, '$.k') AS INTEGER) AS sym FROM events) GROUP BY 1"),
    "agg_argmax": (agg_argmax, "SELECT event_type, CAST(h AS INTEGER) AS busiest, n FROM (SELECT event_type, hour(ts) AS h, count(*) AS n FROM events GROUP BY 1, 2) QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY n DESC, h) = 1"),
    "agg_approx": (agg_approx, None),
    "agg_percentile": (agg_percentile, "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.95), 4) AS p95, round(median(l_quantity), 4) AS median FROM lineitem GROUP BY 1"),
    "agg_regression": (agg_regression, "SELECT l_linestatus, round(regr_slope(l_extendedprice, l_quantity), 5) AS slope, round(corr(l_extendedprice, l_quantity), 8) AS corr, round(covar_samp(l_extendedprice, l_quantity), 2) AS covar FROM lineitem GROUP BY 1"),
    "agg_bitmap": (agg_bitmap, f"SELECT sym, count(DISTINCT t) AS sup FROM ({mining.SEQ_SQL}) s GROUP BY sym"),
    "agg_rollup": grouped("rollup"), "agg_cube": grouped("cube"), "agg_grouping_sets": grouped("sets"),
    "agg_pivot": (agg_pivot, "SELECT CAST(isodow(ts) - 1 AS INTEGER) AS weekday, nullif(count(*) FILTER (event_type = 'click'), 0) AS click, nullif(count(*) FILTER (event_type = 'error'), 0) AS error, nullif(count(*) FILTER (event_type = 'view'), 0) AS view FROM events GROUP BY 1"),
    "agg_unpivot": (agg_unpivot, "SELECT o_orderstatus, 'lo' AS what, min(o_totalprice) AS price FROM orders GROUP BY 1 UNION ALL SELECT o_orderstatus, 'hi', max(o_totalprice) FROM orders GROUP BY 1"),
    "agg_having": (agg_having, f"SELECT sym, count(DISTINCT t) AS sup FROM ({mining.SEQ_SQL}) s GROUP BY sym HAVING count(DISTINCT t) >= 100"),
    "win_ranking": (win_ranking, "SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, round(percent_rank() OVER w, 8) AS pr, round(cume_dist() OVER w, 8) AS cd, CAST(ntile(3) OVER w AS INTEGER) AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)"),
    "win_analytic": (win_analytic, "SELECT event_id, epoch_us(ts) - lag(epoch_us(ts)) OVER w AS gap, lead(event_type) OVER w AS next, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)"),
    "win_rows": (win_rows, "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING), 4) AS running, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving FROM events"),
    "win_range": (win_range, "WITH p AS (SELECT l_suppkey, datediff('day', DATE '1990-01-01', l_shipdate::DATE) AS day, sum(l_quantity) AS q FROM lineitem GROUP BY 1, 2) SELECT l_suppkey, day, round(sum(q) OVER (PARTITION BY l_suppkey ORDER BY day RANGE BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS rolled FROM p"),
    "sort_multi": (sort_multi, "SELECT doc_id, CASE WHEN doc_id % 7 = 0 THEN NULL ELSE lang END AS lang FROM documents ORDER BY lang DESC NULLS FIRST, doc_id LIMIT 150"),
    "topk_global": (topk_global, f"SELECT * FROM ({mining.pair_support('cumulative', 2)[1]}) x ORDER BY sup DESC, s1, s2, gap LIMIT 10"),
    "topk_group": (topk_group, "SELECT c_nationkey, c_custkey, CAST(row_number() OVER w AS INTEGER) AS rn FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) QUALIFY row_number() OVER w <= 3"),
    "limit_offset": (limit_offset, "SELECT o_orderkey FROM orders ORDER BY 1 LIMIT 30 OFFSET 20"),
    "sample_rows": (sample_rows, None),
    **{f"set_{k}": sets(k) for k in ("union", "union_all", "intersect", "intersect_all", "except", "except_all")},
    "sub_scalar": (sql(SUB_SCALAR, "orders"), SUB_SCALAR),
    "sub_exists": (sql(SUB_EXISTS, "customer", "orders"), SUB_EXISTS),
    "sub_in": (sql(SUB_IN, "supplier", "nation", "lineitem"), SUB_IN),
    "cte_plain": (sql(CTE, "orders"), CTE),
    "cte_recursive": (sql(RECURSIVE, "events"), RECURSIVE),
    "values_inline": (values_inline, VALUES),
    "explode_rows": (explode_rows, "SELECT vec_id AS pid, CAST(unnest(range(len(embedding))) AS INTEGER) AS pos, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings"),
}

QUERIES = {name: run for name, (run, _) in PAIRS.items()}
ORACLES = {name: text for name, (_, text) in PAIRS.items() if text}
