"""URL filters: explicit rules first, then association rules mined from labelled URLs. DataFrame and SQL functions only.

FP-growth mines the token combinations of labelled URLs together with a `block` item. Rules {tokens} -> block that pass the
count and confidence bounds, of any length, form an inverted index from each rule's key token (its rarest) to the rule. URLs are
reduced to distinct token sets; only rules whose key token occurs are tried on a set, then checked on the whole set.

Defined results: a null url or one without `://` has an empty host and path, no tokens, and is allowed; null labels and labels
of unknown pages teach nothing; repeated pages are judged row by row; without labels, or with an empty table, no rule is mined;
columns of the pages that have the names of the results are replaced.

The rules, and the token sets that one of them fits, are stored and broadcast up to BROADCAST_BYTES, so that pages of a frequent token or token
set aren't dealt to one task; beyond, Spark joins by shuffle and splits what is skewed.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_BYTES, ascii_lower, written

_URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"
BLOCK = "y:block"
MAX_EXPLICIT = 1000


def host_of(url: Column) -> Column:
    return F.coalesce(ascii_lower(F.regexp_extract(url, _URL, 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _URL, 2), F.lit(""))


def explicit_rule(host: Column, path: Column, rules: list[tuple[str, str]]) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule `host/path` that fits the host or a parent domain and starts the path; null without one.

    rules: (allow|block, 'host/path'), MAX_EXPLICIT at most, as they become one expression."""
    if len(rules) > MAX_EXPLICIT:
        raise ValueError(f"{len(rules)} explicit rules; at most {MAX_EXPLICIT}")
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for action, text in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        at, slash, rest = text.partition("/")
        fits = ((host == at) | F.endswith(host, F.lit("." + at))) & F.startswith(path, F.lit(slash + rest))
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(action)).otherwise(verdict)
    return rule, verdict


def tokens_of(url: Column) -> Column:
    """Sorted distinct tokens: scheme, host and its parents, path parts, suffix, query keys, fragment; digits are masked."""
    host = host_of(url)
    parts = F.split(host, r"\.")
    parents = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.concat(F.lit("h:"), F.array_join(F.slice(parts, i, F.size(parts)), ".")))
    path = F.transform(F.filter(F.split(path_of(url), "/"), lambda p: p != ""), lambda p: F.concat(F.lit("p:"), F.regexp_replace(p, "[0-9]+", "#")))
    query = F.transform(F.filter(F.split(F.regexp_extract(url, r"(?s)^[^?#]*\?([^#]*)", 1), "&"), lambda p: p != ""), lambda p: F.concat(F.lit("q:"), F.regexp_replace(p, "[0-9]+", "#")))
    rest = F.filter(F.array(F.concat(F.lit("s:"), ascii_lower(F.regexp_extract(url, r"(?s)^(.*?)://", 1))), F.concat(F.lit("f:"), F.regexp_extract(url, r"(?s)#(.*)$", 1))), lambda t: F.length(t) > 2)
    return F.when(F.instr(F.coalesce(url, F.lit("")), "://") > 0, F.sort_array(F.array_distinct(F.concat(parents, path, query, rest)))).otherwise(F.array().cast("array<string>"))


def labelled_urls(pages: DataFrame, labels: DataFrame) -> DataFrame:
    """(tokens, blocked): labels carry the page's id as doc_id; toxic or poor pages are unwanted. Several labels of one id: any unwanted one counts."""
    wanted = labels.filter(F.col("quality").isNotNull() | F.col("toxic").isNotNull()).groupBy(F.col("doc_id").alias("page_id")).agg(F.max(((F.coalesce(F.col("toxic"), F.lit(0)) == 1) | (F.coalesce(F.col("quality"), F.lit(1)) == 0)).cast("int")).alias("blocked"))
    known = pages.select("page_id", tokens_of(F.col("url")).alias("tokens")).filter(F.size("tokens") > 0)
    return known.join(wanted, "page_id").select("tokens", "blocked")


def mine_rules(labelled: DataFrame, min_confidence: float = 0.5, min_count: int = 10) -> DataFrame:
    """(antecedent array<string>, support, confidence): sets of tokens that say block, on min_count blocked URLs at least, however large the table."""
    schema = "antecedent array<string>, support double, confidence double"
    total = labelled.count()
    if total == 0:
        return labelled.sparkSession.createDataFrame([], schema)
    items = labelled.select(F.when(F.col("blocked") == 1, F.concat("tokens", F.array(F.lit(BLOCK)))).otherwise(F.col("tokens")).alias("items"))
    # half a row less: the floor is rounded up to rows again, and a quotient may come out a little too large
    least = min(1.0, (min_count - 0.5) / total)
    model = FPGrowth(itemsCol="items", minSupport=least, minConfidence=min_confidence).fit(items)
    rules = model.associationRules.filter((F.size("consequent") == 1) & (F.col("consequent")[0] == BLOCK))
    return rules.select(F.sort_array("antecedent").alias("antecedent"), "support", "confidence")


def _measured(df: DataFrame, name: str, *texts: str) -> DataFrame:
    """df stored, and broadcast up to BROADCAST_BYTES. texts: its columns of text."""
    kept = written(df, name)
    size = kept.agg(F.coalesce(F.sum(sum((F.length(t) for t in texts), F.lit(64))), F.lit(0))).first()[0]
    return F.broadcast(kept) if size <= BROADCAST_BYTES else kept


def match_rules(sets: DataFrame, rules: DataFrame) -> DataFrame:
    """Those of the distinct token sets (signature, tokens) that a rule fits: signature, mined_rule, confidence of the best rule."""
    use = rules.select(F.explode("antecedent").alias("token")).groupBy("token").count()
    keyed = rules.withColumn("rule", F.array_join("antecedent", " + ")).select("rule", "antecedent", "confidence", F.explode("antecedent").alias("token"))
    keyed = keyed.join(use, "token").groupBy("rule").agg(F.first("antecedent").alias("antecedent"), F.first("confidence").alias("confidence"), F.min_by("token", F.struct("count", "token")).alias("token"))
    keyed = _measured(keyed, "rules", "rule", "rule", "token")
    tried = sets.select("signature", "tokens", F.explode("tokens").alias("token")).join(keyed, "token")
    hit = tried.filter(F.size(F.array_except("antecedent", "tokens")) == 0)
    best = F.max(F.struct("confidence", "rule"))
    return hit.groupBy("signature").agg(best["rule"].alias("mined_rule"), best["confidence"].alias("mined_confidence"))


def judge(pages: DataFrame, labels: DataFrame, rules: list[tuple[str, str]], **mining) -> DataFrame:
    """pages with host, path, rule, verdict, mined_rule: the explicit rule's verdict, else block where a mined rule fits, else allow.

    Columns of pages that have these names are replaced."""
    pages = pages.drop("host", "path", "rule", "verdict", "mined_rule", "mined_confidence", "signature")
    mined = mine_rules(labelled_urls(pages, labels), **mining)
    signed = pages.withColumn("signature", F.array_join(tokens_of(F.col("url")), "\x1f"))
    sets = pages.select(tokens_of(F.col("url")).alias("tokens")).filter(F.size("tokens") > 0).groupBy(F.array_join("tokens", "\x1f").alias("signature")).agg(F.first("tokens").alias("tokens"))
    found = _measured(match_rules(sets, mined), "fits", "signature", "mined_rule")
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    rule, verdict = explicit_rule(F.col("host"), F.col("path"), rules)
    out = signed.join(found, "signature", "left").drop("signature").withColumn("host", host).withColumn("path", path)
    return out.withColumn("rule", rule).withColumn("verdict", F.coalesce(verdict, F.when(F.col("mined_rule").isNotNull(), "block").otherwise("allow")))
