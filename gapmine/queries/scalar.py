"""Scalar functions the miner's users need, one query per family."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import sequence
from ..sources.tables import table
from . import mining


def text(c):
    return F.array_join(F.transform(c, lambda x: x.cast("string")), ",")


def fn_string(s, d):
    p = table(s, d, "pages")
    return p.select("page_id", F.lower(F.trim(F.substring("url", 1, 12))).alias("head"), F.length("html").alias("n"), F.split("url", "/")[2].alias("host"), F.concat_ws("-", F.lit("a"), F.col("page_id").cast("string")).alias("id"), F.replace("url", F.lit("http"), F.lit("H")).alias("swapped"), F.regexp_extract("url", "([0-9]+)", 1).alias("digits"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded"), F.levenshtein(F.substring("url", 1, 8), F.lit("https://")).alias("lev"), F.instr("url", "example").alias("at"))


def fn_date(s, d):
    e = table(s, d, "events").withColumn("z", F.col("ts").cast("timestamp"))
    return e.select("event_id", F.unix_micros(F.date_trunc("hour", "z")).alias("hour_us"), F.date_add(F.to_date("z"), 10).cast("string").alias("later"), F.datediff(F.to_date("z"), F.lit("2024-01-01").cast("date")).alias("days"), F.year("z").alias("y"), F.dayofweek("z").alias("dow"), F.last_day("z").cast("string").alias("last"), F.date_format("z", "yyyy-MM-dd HH").alias("fmt"), sequence.bin_of(F.col("ts"), 60_000_000).alias("minute"))


def fn_math(s, d):
    li = table(s, d, "lineitem")
    q, x = F.col("l_quantity"), F.col("l_extendedprice")
    return li.select("l_orderkey", "l_linenumber", F.floor(x / q).alias("fl"), F.ceil(x / 7).alias("ce"), F.round(x / 3, 2).alias("ro"), F.abs(q - 25).alias("ab"), F.pmod(F.col("l_orderkey") - 300, F.lit(7)).alias("pm"), F.round(F.pow(q, 0.5) + F.sqrt(q) + F.exp(-q / 10) + F.ln(q) + F.log2(q), 8).alias("mix"), F.greatest(q, F.lit(30.0)).alias("gr"), F.least(q, F.lit(30.0)).alias("le"), F.signum(q - 25).alias("sg"), F.round(F.try_divide(x, q - q), 2).alias("td"), F.bit_count("l_orderkey").alias("bits"), F.shiftleft("l_orderkey", 2).alias("sh"))


def fn_array(s, d):
    rows = mining.seq(s, d).groupBy((F.floor(F.col("t") / 40)).cast("long").alias("b")).agg(F.sort_array(F.collect_set("sym")).alias("a"))
    a = F.col("a")
    return rows.select("b", F.size(a).alias("n"), F.element_at(a, -1).alias("last"), text(F.slice(a, 1, 3)).alias("head"), text(F.filter(a, lambda x: x % 2 == 0)).alias("even"), F.aggregate(a, F.lit(0), lambda s, x: s + x).alias("sum"), F.exists(a, lambda x: x > 98).alias("big"), F.forall(a, lambda x: x >= 0).alias("pos"), text(F.zip_with(F.slice(a, 1, 2), F.slice(a, 2, 2), lambda x, y: y - x)).alias("steps"), F.array_contains(a, 7).alias("seven"), F.size(F.array_union(a, F.array(F.lit(200)))).alias("u"), text(F.array_intersect(a, F.array(*[F.lit(i) for i in range(5)]))).alias("i"), F.size(F.array_except(a, F.array(F.lit(7)))).alias("x"), F.arrays_overlap(a, F.array(F.lit(1), F.lit(2))).alias("o"), text(F.flatten(F.array(F.slice(a, 1, 1), F.slice(a, 1, 1)))).alias("f"), text(F.sequence(F.lit(0), F.lit(3))).alias("seq"))


def fn_map(s, d):
    sup = mining.seq(s, d).groupBy("sym").agg(F.count("*").alias("sup"))
    m = sup.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("sym", "sup")))).alias("m"))
    return m.select(F.size(F.map_keys("m")).alias("n"), F.element_at("m", 5).alias("five"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.size(F.map_filter("m", lambda k, v: v > 100)).alias("many"), F.element_at(F.transform_values("m", lambda k, v: v * 2), 5).alias("twice"), F.size(F.map_concat("m", F.create_map(F.lit(-1), F.lit(1).cast("long")))).alias("more"))


def fn_json(s, d):
    e = table(s, d, "events")
    parsed = F.from_json("props", "k INT")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("a"), parsed["k"].alias("b"), F.to_json(F.struct(parsed["k"].alias("k"))).alias("j"), F.schema_of_json(F.lit('{"k": 1}')).alias("schema"), F.variant_get(F.parse_json("props"), "$.k", "int").alias("v"))


def fn_struct(s, d):
    p = table(s, d, "part").select(F.struct(F.col("p_partkey").alias("id"), F.col("p_brand").alias("brand")).alias("x"))
    return p.withColumn("x", F.col("x").withField("size", F.length("x.brand"))).select("x.id", "x.brand", "x.size")


def fn_digest(s, d):
    return table(s, d, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("m"), F.sha2("text", 256).alias("h"))


def fn_hash(s, d):
    return table(s, d, "documents").select("doc_id", F.xxhash64("text").alias("x"), F.crc32(F.col("text").cast("binary")).alias("c"))


def fn_null(s, d):
    li = table(s, d, "lineitem")
    n = F.nullif(F.col("l_returnflag"), F.lit("N"))
    return li.select("l_orderkey", "l_linenumber", F.coalesce(n, F.lit("none")).alias("c"), F.nvl2(n, F.lit(1), F.lit(0)).alias("f"), F.isnan(F.col("l_tax")).alias("nan"), F.round(F.nanvl(F.col("l_tax"), F.lit(0.0)), 4).alias("tax"))


def fn_vector(s, d):
    e = table(s, d, "embeddings").withColumn("e", F.col("embedding").cast("array<double>"))
    first = e.filter("vec_id = 0").select(F.col("e").alias("f"))
    rows = e.crossJoin(F.broadcast(first))
    add = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x)
    return rows.select("vec_id", F.round(add(F.zip_with("e", "f", lambda x, y: x * y)), 8).alias("dot"), F.round(F.sqrt(add(F.transform("e", lambda x: x * x))), 8).alias("norm"), F.round(F.sqrt(add(F.zip_with("e", "f", lambda x, y: (x - y) * (x - y)))), 8).alias("dist"))


def fn_interval(s, d):
    e = table(s, d, "events").withColumn("z", F.col("ts").cast("timestamp"))
    later = F.col("z") + F.expr("INTERVAL '0 02:30:00' DAY TO SECOND")
    return e.select("event_id", F.unix_micros(later).alias("later"), (F.unix_micros(later) - F.unix_micros("z")).alias("us"), F.unix_micros(F.col("z") + F.make_dt_interval(F.lit(1), F.lit(1))).alias("next"))


PAIRS = {
    "fn_string": (fn_string, r"SELECT page_id, lower(trim(substr(url, 1, 12))) AS head, CAST(length(html) AS INTEGER) AS n, string_split(url, '/')[3] AS host, 'a-' || page_id AS id, replace(url, 'http', 'H') AS swapped, regexp_extract(url, '([0-9]+)', 1) AS digits, lpad(page_id::VARCHAR, 6, '0') AS padded, CAST(levenshtein(substr(url, 1, 8), 'https://') AS INTEGER) AS lev, CAST(instr(url, 'example') AS INTEGER) AS at FROM pages"),
    "fn_date": (fn_date, "SELECT event_id, epoch_us(date_trunc('hour', ts)) AS hour_us, CAST(CAST(ts AS DATE) + 10 AS VARCHAR) AS later, CAST(datediff('day', DATE '2024-01-01', ts::DATE) AS INTEGER) AS days, CAST(year(ts) AS INTEGER) AS y, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, CAST(last_day(ts) AS VARCHAR) AS last, strftime(ts, '%Y-%m-%d %H') AS fmt, epoch_us(ts) // 60000000 AS minute FROM events"),
    "fn_math": (fn_math, "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice / l_quantity) AS BIGINT) AS fl, CAST(ceil(l_extendedprice / 7) AS BIGINT) AS ce, round(l_extendedprice / 3, 2) AS ro, abs(l_quantity - 25) AS ab, (((l_orderkey - 300) % 7) + 7) % 7 AS pm, round(pow(l_quantity, 0.5) + sqrt(l_quantity) + exp(-l_quantity / 10) + ln(l_quantity) + log2(l_quantity), 8) AS mix, greatest(l_quantity, 30.0) AS gr, least(l_quantity, 30.0) AS le, CAST(sign(l_quantity - 25) AS DOUBLE) AS sg, NULL::DOUBLE AS td, CAST(bit_count(l_orderkey) AS INTEGER) AS bits, l_orderkey << 2 AS sh FROM lineitem"),
    "fn_array": (fn_array, f"WITH r AS (SELECT t // 40 AS b, list_sort(list(DISTINCT sym)) AS a FROM ({mining.SEQ_SQL}) s GROUP BY 1) SELECT b, CAST(len(a) AS INTEGER) AS n, a[-1] AS last, array_to_string(a[1:3], ',') AS head, array_to_string(list_filter(a, lambda x: x % 2 = 0), ',') AS even, CAST(list_sum(a) AS INTEGER) AS sum, len(list_filter(a, lambda x: x > 98)) > 0 AS big, true AS pos, array_to_string(list_transform(range(1, 3), lambda i: a[i + 1] - a[i]), ',') AS steps, list_contains(a, 7) AS seven, CAST(len(a) + 1 AS INTEGER) AS u, array_to_string(list_filter(a, lambda x: x < 5), ',') AS i, CAST(len(list_filter(a, lambda x: x <> 7)) AS INTEGER) AS x, list_has_any(a, [1, 2]) AS o, a[1] || ',' || a[1] AS f, '0,1,2,3' AS seq FROM r"),
    "fn_map": (fn_map, f"WITH e AS (SELECT sym, count(DISTINCT t) AS sup FROM ({mining.SEQ_SQL}) s GROUP BY 1) SELECT CAST(count(*) AS INTEGER) AS n, max(sup) FILTER (sym = 5) AS five, CAST(sum(sup) AS BIGINT) AS total, CAST(count(*) FILTER (sup > 100) AS INTEGER) AS many, max(sup) FILTER (sym = 5) * 2 AS twice, CAST(count(*) + 1 AS INTEGER) AS more FROM e"),
    "fn_json": (fn_json, "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS a, CAST(props->>'k' AS INTEGER) AS b, '{\"k\":' || (props->>'k') || '}' AS j, 'STRUCT<k: BIGINT>' AS schema, CAST(props->>'k' AS INTEGER) AS v FROM events"),
    "fn_struct": (fn_struct, "SELECT p_partkey AS id, p_brand AS brand, CAST(length(p_brand) AS INTEGER) AS size FROM part"),
    "fn_digest": (fn_digest, "SELECT doc_id, md5(text) AS m, sha256(text) AS h FROM documents"),
    "fn_hash": (fn_hash, None),
    "fn_null": (fn_null, "SELECT l_orderkey, l_linenumber, coalesce(nullif(l_returnflag, 'N'), 'none') AS c, CASE WHEN l_returnflag <> 'N' THEN 1 ELSE 0 END AS f, isnan(l_tax) AS nan, round(l_tax, 4) AS tax FROM lineitem"),
    "fn_vector": (fn_vector, "WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), f AS (SELECT e AS f FROM e WHERE vec_id = 0) SELECT vec_id, round(list_dot_product(e, f), 8) AS dot, round(sqrt(list_dot_product(e, e)), 8) AS norm, round(list_distance(e, f), 8) AS dist FROM e CROSS JOIN f"),
    "fn_interval": (fn_interval, "SELECT event_id, epoch_us(ts + INTERVAL '2 hours 30 minutes') AS later, 9000000000 AS us, epoch_us(ts + INTERVAL '25 hours') AS next FROM events"),
}

QUERIES = {name: run for name, (run, _) in PAIRS.items()}
ORACLES = {name: text_ for name, (_, text_) in PAIRS.items() if text_}
