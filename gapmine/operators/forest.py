"""Patterns as a prefix forest: a node is an event at a time relative to the first; patterns with a common start share nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _prefixes(patterns: DataFrame) -> DataFrame:
    rel = F.concat(F.array(F.lit(0).cast("long")), F.transform(F.sequence(F.lit(1), F.size("gap")), lambda j: F.aggregate(F.slice("gap", 1, j), F.lit(0).cast("long"), lambda a, g: a + g)))
    path = F.transform(F.arrays_zip(F.col("ev").alias("sym"), rel.alias("rel")), lambda x: F.concat_ws("@", x["sym"].cast("string"), x["rel"].cast("string")))
    rows = patterns.filter(F.size("ev") > 1).withColumn("rel", rel).withColumn("path", path)
    rows = rows.select("pid", "ev", "rel", "path", F.explode(F.sequence(F.lit(1), F.size("ev"))).alias("depth"))
    text = lambda n: F.array_join(F.slice("path", 1, n), "/")
    return rows.select("pid", "depth", F.element_at("ev", F.col("depth")).alias("sym"), F.element_at("rel", F.col("depth")).alias("rel"), text(F.col("depth")).alias("path"), F.when(F.col("depth") > 1, text(F.col("depth") - 1)).alias("up"), (F.col("depth") == F.size("ev")).alias("end"))


def build(patterns: DataFrame) -> DataFrame:
    """(node, parent, depth, sym, rel, leaf, pid) for patterns (pid, ev, gap). Nodes are named by the md5 of their path."""
    own = F.md5(F.col("path").cast("binary"))
    rows = _prefixes(patterns).groupBy("path", "up", "depth", "sym", "rel").agg(F.min(F.when(F.col("end"), F.col("pid"))).alias("pid"))
    return rows.select(own.alias("node"), F.md5(F.col("up").cast("binary")).alias("parent"), "depth", "sym", "rel", F.col("pid").isNotNull().alias("leaf"), "pid")


def paths(nodes: DataFrame, most: int = 16) -> DataFrame:
    """(pid, ev, gap) of all leaves, by joining upwards once per depth."""
    depth = nodes.select(F.max("depth")).first()[0] or 0
    if depth > most:
        raise ValueError(f"a forest of depth {depth}; at most {most}")
    up = nodes.select(F.col("node").alias("at"), F.col("parent").alias("next"), F.col("sym").alias("up_sym"), F.col("rel").alias("up_rel"))
    rows = nodes.filter("leaf").select("pid", F.col("parent").alias("at"), F.array("sym").alias("ev"), F.array("rel").alias("rel"))
    for _ in range(1, depth):
        rows = rows.join(up, "at", "left").select("pid", F.col("next").alias("at"), F.when(F.col("up_sym").isNull(), F.col("ev")).otherwise(F.concat(F.array("up_sym"), "ev")).alias("ev"), F.when(F.col("up_rel").isNull(), F.col("rel")).otherwise(F.concat(F.array("up_rel"), "rel")).alias("rel"))
    gap = F.zip_with(F.slice("rel", 2, F.size("rel") - 1), F.slice("rel", 1, F.size("rel") - 1), lambda b, a: b - a)
    return rows.select("pid", "ev", gap.alias("gap"))


def leaves(nodes: DataFrame, postings: DataFrame) -> DataFrame:
    """(node, pid, wid): the windows at the leaves."""
    return nodes.filter("leaf").select("node", "pid").join(postings, "pid")


def _kept(nodes: DataFrame, good: DataFrame) -> DataFrame:
    """Nodes that are, or stand above, one of `good` (node)."""
    depth = nodes.select(F.max("depth")).first()[0] or 0
    links = nodes.select("node", "parent")
    reached, level = good.select("node"), good.select("node")
    for _ in range(1, depth):
        level = links.join(level, "node", "left_semi").filter("parent is not null").select(F.col("parent").alias("node")).distinct()
        reached = reached.unionByName(level)
    return nodes.join(reached.distinct(), "node", "left_semi")


def extend(nodes: DataFrame, patterns: DataFrame) -> DataFrame:
    """The forest with more patterns in it."""
    both = nodes.unionByName(build(patterns))
    return both.groupBy("node", "parent", "depth", "sym", "rel").agg(F.max("leaf").alias("leaf"), F.min("pid").alias("pid"))


def prune_leaves(nodes: DataFrame, keep: DataFrame) -> DataFrame:
    """Leaves of the largest depth whose pid isn't in keep (pid) go; other leaves and the inner nodes under them stay for compact()."""
    depth = nodes.agg(F.max("depth").alias("d"))
    marked = nodes.join(keep.select("pid").distinct().withColumn("good", F.lit(True)), "pid", "left").crossJoin(F.broadcast(depth))
    return marked.filter(~(F.col("leaf") & (F.col("depth") == F.col("d")) & F.col("good").isNull())).select(*nodes.columns)


def compact(nodes: DataFrame, depth: int) -> DataFrame:
    """Only leaves of this depth stay, with what is above them."""
    good = nodes.filter(F.col("leaf") & (F.col("depth") == depth))
    inner = _kept(nodes, good)
    return inner.withColumn("leaf", F.col("leaf") & (F.col("depth") == depth)).withColumn("pid", F.when(F.col("leaf"), F.col("pid")))


def flat_nodes(patterns: DataFrame) -> DataFrame:
    """The same without sharing: one node per event of each pattern."""
    return _prefixes(patterns).select("pid", "depth", "sym", "rel")


def space_reduction(patterns: DataFrame) -> DataFrame:
    """One row: flat, shared, saving in percent; not a number where there are no nodes to share."""
    flat = patterns.filter(F.size("ev") > 1).agg(F.coalesce(F.sum(F.size("ev")), F.lit(0)).alias("flat"))
    shared = build(patterns).agg(F.count("*").alias("shared"))
    return flat.crossJoin(shared).select("flat", "shared", F.when(F.col("flat") > 0, 100 * (1 - F.col("shared") / F.col("flat"))).otherwise(F.lit(float("nan"))).alias("saving"))
