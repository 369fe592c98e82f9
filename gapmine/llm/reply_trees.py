"""Reply trees: root-to-leaf paths by iterative self-joins, ranked by score, each formatted as one conversation.

Ancestor tables for distances 1, 2, 4, ... come from joining each table with itself, until none is left. Paths are then
enumerated from the leaves: each step, from the longest distance to the shortest, puts beside every message found the one that far
above it. A tree of depth d takes log2(d) joins each way, and every join is by (tree, message), so that a large tree spreads
over all tasks. Texts join last, for the chosen paths only.

Defined results: a parent that doesn't exist counts as none; messages without an id are left out; messages on a cycle and
branches that hang from one have no root and give no path; null trees form one tree; null roles and texts are empty, null scores 0;
repeated ids keep the smallest row; ties in score go to the smaller leaf; a table without rows gives none.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import chat_format
from .common import written

_KEY = ["tree_key", "node"]


def _keyed(messages: DataFrame, unique: bool) -> DataFrame:
    key = F.coalesce(F.concat(F.lit("t"), F.col("tree").cast("string")), F.lit("null"))
    rows = messages.filter("node is not null").select("tree", key.alias("tree_key"), "node", "parent", F.coalesce(F.col("score").cast("double"), F.lit(0.0)).alias("score"), "role", "text")
    if unique:
        return rows
    least = rows.groupBy("tree_key", "node").agg(F.min(F.struct("tree", "parent", "score", "role", "text")).alias("m"))
    return least.select("tree_key", "node", "m.*")


def paths(keyed: DataFrame) -> DataFrame:
    """(tree_key, leaf, node, up): every message of every root-to-leaf path; up is its distance from the leaf."""
    nodes = written(keyed.select(*_KEY, "parent"), "nodes")
    ids = nodes.select(*_KEY)
    links = nodes.filter("parent is not null and parent <> node")
    step = written(links.join(ids.withColumnRenamed("node", "parent"), ["tree_key", "parent"], "left_semi").select(*_KEY, F.col("parent").alias("above")), "above")
    most, jumps = nodes.count(), []
    while not step.isEmpty() and 2 ** len(jumps) <= most:
        jumps.append(step)
        further = step.select("tree_key", F.col("node").alias("above"), F.col("above").alias("further"))
        step = written(step.join(further, ["tree_key", "above"]).select(*_KEY, F.col("further").alias("above")), "above")
    parents = jumps[0].select("tree_key", F.col("above").alias("node")).distinct() if jumps else None
    own_loops = nodes.filter("parent = node").select(*_KEY)
    leaves = ids.join(own_loops, _KEY, "left_anti")
    if parents is not None:
        leaves = leaves.join(parents, _KEY, "left_anti")
    if not step.isEmpty():  # still someone above after more steps than there are messages: a cycle
        leaves = leaves.join(step.select(*_KEY), _KEY, "left_anti")
    found = leaves.select("tree_key", F.col("node").alias("leaf"), "node", F.lit(0).cast("long").alias("up"))
    for k in reversed(range(len(jumps))):
        here = F.struct("node", "up")
        above = F.when(F.col("above").isNotNull(), F.array(here, F.struct(F.col("above").alias("node"), (F.col("up") + 2**k).alias("up")))).otherwise(F.array(here))
        found = found.join(jumps[k], _KEY, "left").select("tree_key", "leaf", F.inline(above))
    return found


def conversations(messages: DataFrame, *, best: int | None = None, learned: str = "assistant", unique: bool = False) -> DataFrame:
    """messages (tree, node, parent, score, role, text) -> one row per chosen path: tree, leaf, branch_rank, branch_score, n_turns, formatted, loss_spans.

    best: how many branches of each tree stay, by mean score; all without it. unique: whether (tree, node) is known to be unique."""
    keyed = _keyed(messages, unique)
    rows = written(keyed, "messages")
    found = written(paths(rows), "paths")
    scored = found.join(rows.select(*_KEY, "score"), _KEY).groupBy("tree_key", "leaf").agg(F.avg("score").alias("branch_score"))
    place = F.row_number().over(Window.partitionBy("tree_key").orderBy(F.desc("branch_score"), "leaf"))
    chosen = scored.withColumn("branch_rank", place)
    if best is not None:
        chosen = chosen.filter(F.col("branch_rank") <= best)
    turns = found.join(chosen, ["tree_key", "leaf"]).join(rows.select(*_KEY, "tree", "role", "text"), _KEY)
    lists = turns.groupBy("tree_key", "leaf", "tree", "branch_rank", "branch_score").agg(F.sort_array(F.collect_list(F.struct((-F.col("up")).alias("at"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")))).alias("turns"))

    def formatted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        span = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))
        for batch in batches:
            texts, spans, sizes = [], [], []
            for own in batch.column(4):
                own = [(t["role"], t["text"]) for t in own.as_py()]
                text, marks = chat_format.render(own, learned)
                texts.append(text)
                spans.append([{"start": a, "end": b} for a, b in marks])
                sizes.append(len(own))
            columns = [*(batch.column(k) for k in range(4)), pa.array(sizes, pa.int64()), pa.array(texts, pa.string()), pa.array(spans, span)]
            yield pa.RecordBatch.from_arrays(columns, names=["tree", "leaf", "branch_rank", "branch_score", "n_turns", "formatted", "loss_spans"])

    kinds = dict(lists.dtypes)
    schema = f"tree {kinds['tree']}, leaf {kinds['leaf']}, branch_rank int, branch_score double, n_turns long, formatted string, loss_spans array<struct<start:int,end:int>>"
    return lists.select("tree", "leaf", "branch_rank", "branch_score", "turns").mapInArrow(formatted, schema)
