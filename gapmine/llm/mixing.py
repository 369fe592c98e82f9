"""Mixing sources to target weights: DataFrame functions only.

A first pass adds up the tokens of each source. The sources, few against the documents, get targets by water-filling: all
sources share the total by weight, no source above `cap` times its own size, and what capped sources leave is shared again by
weight. A document is then taken floor(rate) times, plus once more with the probability of the fraction, decided by a hash of
its id, so reruns agree. The hash is turned by one of `turns` shifts, the same for all documents of a source: each shift is a
draw of the same probability, and the one whose words come closest to the target is used, so that a few long documents
don't move a small source away from its target.

Defined results: null or empty texts have size 0 and are taken like others (0 words); null sources form one source, the last
one; repeated rows are rows of their own, but share their draw, as it depends on seed and id only; an empty table gives an
empty result; with a total of 0 every rate is 0; mix() keeps all columns as they are, whatever their names; plan_mix() replaces columns that have the
names of its results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_BYTES, unit_hash, unused, word_count, written

RESULTS = ("mix_size", "mix_source_size", "mix_target", "mix_copies")


def source_targets(sized: DataFrame, size_col: str, source_col: str, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0) -> DataFrame:
    """One row per source: mix_source, source_size, weight, target, rate. Weights repeat over the sources in code-point order, null last.

    The windows below run over one row per source, after the aggregation."""
    per = sized.groupBy(F.col(source_col).alias("mix_source")).agg(F.sum(size_col).alias("source_size"))
    rank = F.row_number().over(Window.orderBy(F.col("mix_source").isNull(), "mix_source")) - 1
    pick = F.element_at(F.array(*[F.lit(int(w)) for w in weights]), (rank % len(weights) + 1).cast("int"))
    room = F.lit(float(cap)) * F.col("source_size")
    per = per.withColumn("weight", pick).withColumn("room", room).withColumn("fill", F.col("room") / F.col("weight"))
    ordered = Window.orderBy("fill", F.col("mix_source").isNull(), "mix_source")
    before, after = ordered.rowsBetween(Window.unboundedPreceding, -1), ordered.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy()
    per = per.withColumn("level", (F.sum("source_size").over(everything) - F.coalesce(F.sum("room").over(before), F.lit(0.0))) / F.sum("weight").over(after))
    # the water stands where the level first stays under what the next source can hold
    per = per.withColumn("level", F.coalesce(F.min(F.when(F.col("level") <= F.col("fill"), F.struct("fill", "level"))).over(everything)["level"], F.lit(float("inf"))))
    target = F.least(F.col("room"), F.col("level") * F.col("weight"))
    return per.select("mix_source", "source_size", "weight", target.alias("target"), F.when(F.col("source_size") > 0, F.least(target / F.col("source_size"), F.lit(float(cap)))).otherwise(F.lit(0.0)).alias("rate"))


def _turned(draw: Column, turn: Column, turns: int) -> Column:
    """A draw in [0, 1) moved by turn / turns, around the end."""
    moved = draw + turn / F.lit(float(turns))
    return moved - F.floor(moved)


def _planned(docs: DataFrame, plan: str, *, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", size_col: str | None = None, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0, seed: int = 17, turns: int = 32) -> DataFrame:
    """docs with a struct column `plan` of RESULTS.

    Ids, sources and sizes are stored once for the sums. The targets are stored and measured before the join: up to
    BROADCAST_BYTES of them are broadcast, so that documents of a hot source aren't dealt to one task; beyond, Spark joins by
    shuffle and splits what is skewed."""
    size = word_count(F.col(text_col)) if size_col is None else F.coalesce(F.col(size_col), F.lit(0)).cast("long")
    sizes = written(docs.select(unit_hash(F.col(id_col), seed).alias("draw"), F.col(source_col).alias("mix_source"), size.alias("mix_size")), "sizes")
    goals = written(source_targets(sizes, "mix_size", "mix_source", weights, cap), "targets")
    # a name, and five numbers
    few = goals.agg(F.coalesce(F.sum(F.length(F.coalesce(F.col("mix_source").cast("string"), F.lit(""))) + 64), F.lit(0))).first()[0] <= BROADCAST_BYTES
    rates = goals.select(F.col("mix_source").alias("goal_source"), "rate", "target")
    drawn = sizes.join(F.broadcast(rates) if few else rates, F.col("mix_source").eqNullSafe(F.col("goal_source")))
    drawn = drawn.withColumn("turn", F.explode(F.sequence(F.lit(0), F.lit(turns - 1))))
    hit = (_turned(F.col("draw"), F.col("turn"), turns) < F.col("rate") - F.floor("rate")).cast("long")
    sums = drawn.groupBy("goal_source", "turn").agg(F.sum(F.col("mix_size") * (F.floor("rate") + hit)).alias("taken"), F.max("target").alias("target"))
    best = sums.groupBy("goal_source").agg(F.min_by("turn", F.struct(F.abs(F.col("taken") - F.col("target")), "turn")).alias("mix_turn"))
    goals = goals.join(best, goals["mix_source"].eqNullSafe(best["goal_source"]))
    key, goal = unused(docs.columns, "mix_key"), unused(docs.columns, "mix_goal")
    goals = written(goals.select(F.col("goal_source").alias(key), F.struct("source_size", "target", "rate", F.col("mix_turn").alias("turn")).alias(goal)), "goals")
    joined = docs.join(F.broadcast(goals) if few else goals, F.col(source_col).eqNullSafe(F.col(key)), "left")
    rate, turn = F.col(goal)["rate"], F.col(goal)["turn"]
    extra = (_turned(unit_hash(F.col(id_col), seed), turn, turns) < rate - F.floor(rate)).cast("long")
    result = F.struct(size.alias("mix_size"), F.col(goal)["source_size"].alias("mix_source_size"), F.col(goal)["target"].alias("mix_target"), (F.floor(rate) + extra).cast("long").alias("mix_copies"))
    return joined.withColumn(plan, result).drop(key, goal)


def plan_mix(docs: DataFrame, **options) -> DataFrame:
    """docs with mix_size, mix_source_size, mix_target and mix_copies (how often the mix takes the row). Options: those of _planned."""
    plan = unused(docs.columns, "mix_plan")
    planned = _planned(docs, plan, **options)
    kept = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in RESULTS]
    return planned.select(*kept, *[F.col(plan)[c].alias(c) for c in RESULTS])


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed rows themselves, in the columns of docs: each row as often as planned."""
    plan = unused(docs.columns, "mix_plan")
    copies = F.col(plan)["mix_copies"]
    planned = _planned(docs, plan, **options).filter(copies > 0)
    return planned.withColumn(plan, F.explode(F.sequence(F.lit(1).cast("long"), copies))).select(*[F.col(f"`{c}`") for c in docs.columns])
