"""Nearest-vector searches as products of query blocks and candidate blocks.

Vectors are packed into blocks by the task that reads them (no shuffle). Query blocks are broadcast while all of them are small,
else replicated over salts, one for each SALT_BYTES of candidates, and joined; each meeting of two blocks is one tile, worked on with matrix products.
A task carries the k best of each query from tile to tile: the kth is a bound for the tiles that follow, and only the best of the task leave it.

Two searches share this frame:

* `top_inner_products`, exact, by a vector-approximation file: components become integers, and cells of equal width keep only the cell number;
  a product with the cells bounds each score from both sides; exact vectors are then read in the order of their upper bounds until
  the kth best is certain. Integers of any size are computed exactly; scores beyond 64 bits saturate, and count as equal there.
* `nearest`, by int8 codes with one scale per vector: the product tile of codes gives distances whose error the residual norms
  bound; the pairs that survive are computed in double precision and merged by heaps. The bounds make it exact as well.

Of equal vectors only the k + 1 with the smallest ids can be among the k answers, so the others of such a group are left out
first, which loses nothing. Groups are found by hash counts; only the rows of large groups are shuffled whole.

Defined results: vectors that are null or hold null or non-finite components take no part (for `nearest`, zero vectors neither);
vectors of different length are not compared; a query's own row, that is one row of the same id and vector, is no candidate; other rows of its id are;
each query row is answered, repeated ones too; with fewer candidates than k all are returned; ties go to the smaller id; rows with a null id take no part; columns other
than id and vector are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written

QUERY_BLOCK, CANDIDATE_BLOCK = 512, 2048
BROADCAST_BYTES, SALT_BYTES = 32_000_000, 64_000_000
#: Queries whose best a task holds before it sends them on.
HELD_QUERIES = 200_000
_PACKED = "dim int, block long, ids binary, codes binary, extra binary, vectors binary"


def usable(vectors: DataFrame, id_col: str, vector_col: str, zero: bool) -> DataFrame:
    """(vec_id, v array<double>) of the vectors that take part."""
    v = F.col(vector_col).cast("array<double>")
    fine = F.col(vector_col).isNotNull() & F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False))
    if not zero:
        fine = fine & F.exists(v, lambda x: x != 0)
    return vectors.filter(fine).select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).filter("vec_id is not null")


def without_spare_copies(rows: DataFrame, k: int) -> DataFrame:
    """Keeps the k + 1 smallest ids of each group of equal vectors."""
    hashed = rows.withColumn("group_hash", F.xxhash64("v"))
    large = written(hashed.groupBy("group_hash").count().filter(F.col("count") > k + 1).select("group_hash"), "large-groups")
    many = large.count()
    if not many:
        return rows
    some = F.broadcast(large) if 16 * many <= BROADCAST_BYTES else large
    place = F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))
    few = hashed.join(some, "group_hash", "left_semi").withColumn("place", place).filter(F.col("place") <= k + 1)
    return hashed.join(some, "group_hash", "left_anti").select("vec_id", "v").unionByName(few.select("vec_id", "v"))


def _encode_cells(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(int8 cells, exponent of their width) of vectors; one width for the block."""
    most = float(np.abs(v).max()) if v.size else 0.0
    exponent = max(-6, int(np.frexp(most)[1]) - 7) if most else -6
    return np.floor(np.ldexp(v, -exponent)).clip(-128, 127).astype("int8"), np.array([exponent], "int64")


def _encode_scaled(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(int8 codes, scales and residual norms) of double vectors."""
    scale = np.abs(v).max(axis=1, initial=0.0) / 127.0
    scale[scale == 0] = 1.0
    codes = np.rint(v / scale[:, None]).astype("int8")
    residual = np.sqrt(((v - codes * scale[:, None]) ** 2).sum(axis=1))
    return codes, np.concatenate((scale, residual))


def packed(rows: DataFrame, size: int, kind: str) -> DataFrame:
    """Blocks of up to `size` vectors: ids, int8 codes, what the bounds need, and the vectors themselves."""
    encode = _encode_cells if kind == "cells" else _encode_scaled

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: dict[int, tuple[list, list]] = {}
        made = 0

        def block(dim: int) -> pa.RecordBatch:
            ids, parts = waiting.pop(dim)
            v = np.array(parts, "float64").reshape(len(ids), dim)
            codes, extra = encode(v)
            values = (dim, made, np.array(ids, "int64").tobytes(), codes.tobytes(), extra.tobytes(), v.tobytes())
            kinds = (pa.int32(), pa.int64(), *[pa.binary()] * 4)
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(values, kinds)], names=["dim", "block", "ids", "codes", "extra", "vectors"])

        for batch in batches:
            ends, flat = batch.column(1).offsets.to_numpy(), batch.column(1).values.to_numpy(zero_copy_only=False)
            for i, vec_id in enumerate(batch.column(0).to_pylist()):
                part = flat[ends[i] : ends[i + 1]]
                ids, parts = waiting.setdefault(len(part), ([], []))
                ids.append(vec_id)
                parts.append(part)
                if len(ids) >= size:
                    yield block(len(part))
                    made += 1
        for dim in list(waiting):
            yield block(dim)
            made += 1

    return rows.select("vec_id", "v").mapInArrow(pack, _PACKED)


_BLOCK = ("ids", "codes", "extra", "vectors")


def _tiles(queries: DataFrame, candidates: DataFrame) -> DataFrame:
    """Every query block beside every candidate block of the same dimension."""
    queries = written(queries.select(F.monotonically_increasing_id().alias("qb"), "dim", *[F.col(c).alias(f"q_{c}") for c in _BLOCK]), "queries")
    size = queries.agg(F.coalesce(F.sum(F.length("q_ids") + F.length("q_codes") + F.length("q_extra") + F.length("q_vectors")), F.lit(0))).first()[0]
    if size <= BROADCAST_BYTES:
        return candidates.join(F.broadcast(queries), "dim")
    candidates = written(candidates, "candidates")
    salts = -(-(candidates.agg(F.coalesce(F.sum(F.length("codes") + F.length("vectors")), F.lit(0))).first()[0]) // SALT_BYTES) or 1
    salted = queries.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return candidates.withColumn("salt", F.pmod(F.xxhash64("ids"), F.lit(salts)).cast("int")).join(salted, ["dim", "salt"])


class _Tile:
    def __init__(self, row: dict):
        dim = row["dim"]
        self.q_ids, self.c_ids = (np.frombuffer(row[c], "int64") for c in ("q_ids", "ids"))
        self.q_codes, self.c_codes = (np.frombuffer(row[c], "int8").reshape(len(i), dim) for c, i in (("q_codes", self.q_ids), ("codes", self.c_ids)))
        self.q, self.c = (np.frombuffer(row[c], "float64").reshape(len(i), dim) for c, i in (("q_vectors", self.q_ids), ("vectors", self.c_ids)))
        self.q_extra, self.c_extra = row["q_extra"], row["extra"]
        # rows that may be the query's own: of its id and vector
        self.own = self.q_ids[:, None] == self.c_ids[None, :]
        at = np.nonzero(self.own)
        self.own[at] = (self.q[at[0]] == self.c[at[1]]).all(axis=1)


TOP = 2**63 - 1


def _integers(v: np.ndarray) -> list[int]:
    """256 x of components that are multiples of 1/256."""
    return [int(x) * 256 if abs(x) >= 2.0**53 else int(x * 256) for x in v.tolist()]


def _exact_products(q: np.ndarray, c: np.ndarray) -> list[int]:
    """Inner products of the integers 256 x; beyond 64 bits they saturate."""
    if q.size == 0:
        return [0] * len(c)
    most = float(np.abs(q).max()) * 256, float(np.abs(c).max(initial=0)) * 256
    if max(most) < 2**62 and most[0] * most[1] * len(q) < 2**62:
        return ((c * 256).astype("int64") @ (q * 256).astype("int64")).tolist()
    own = _integers(q)
    return [max(-TOP - 1, min(TOP, sum(a * b for a, b in zip(own, _integers(x))))) for x in c]


def tile_by_cells(tile: _Tile, k: int, known: np.ndarray) -> Iterator[tuple[int, int, int, bool]]:
    """(query's place, vec_id, score, own) of the tile's k best for each query, and of rows that may be its own. known: a score that k others have, by query."""
    exponent = int(np.frombuffer(tile.c_extra, "int64")[0])
    q = tile.q
    with np.errstate(over="ignore", invalid="ignore"):
        base = np.ldexp(q @ tile.c_codes.T.astype("float64"), exponent)
        width = np.ldexp(1.0, exponent)
        up, down = width * np.maximum(q, 0).sum(axis=1), width * np.minimum(q, 0).sum(axis=1)
        slop = np.abs(q).sum(axis=1) * np.ldexp(1e-12, exponent + 7)  # of the products themselves
        upper, lower = (base + (up + slop)[:, None]) * 65536.0, (base + (down - slop)[:, None]) * 65536.0
    upper = np.where(np.isnan(upper), np.inf, upper).clip(-float(TOP), float(TOP))
    lower = np.where(np.isnan(lower) | ~np.isfinite(base), -np.inf, lower).clip(-float(TOP), float(TOP))
    upper = np.where(np.isfinite(base), upper, float(TOP))
    lower[tile.own] = -np.inf
    n = upper.shape[1]
    sure = np.partition(lower, n - k, axis=1)[:, n - k] if n > k else np.full(len(q), -np.inf)
    sure = np.maximum(sure, known)
    for i in range(len(q)):
        left = np.flatnonzero((upper[i] >= sure[i]) & ~tile.own[i])
        left = left[np.argsort(-upper[i, left], kind="stable")]
        best: list[tuple[int, int]] = []  # a heap of (score, -vec_id)
        step = 4 * k
        for at in range(0, len(left), step):
            if len(best) == k and upper[i, left[at]] < best[0][0]:
                break
            some = left[at : at + step]
            for score, vec_id in zip(_exact_products(q[i], tile.c[some]), tile.c_ids[some].tolist()):
                if len(best) < k:
                    heapq.heappush(best, (score, -vec_id))
                elif (score, -vec_id) > best[0]:
                    heapq.heapreplace(best, (score, -vec_id))
        for score, minus in best:
            yield i, -minus, score, False
        for j in np.flatnonzero(tile.own[i]).tolist():
            yield i, int(tile.c_ids[j]), _exact_products(q[i], tile.c[j : j + 1])[0], True


def tile_by_codes(tile: _Tile, k: int, known: np.ndarray) -> Iterator[tuple[int, int, float, bool]]:
    """(query's place, vec_id, distance, own) of the tile's k nearest for each query, and of rows that may be its own. known: a distance that k others have, by query."""
    nq, nc = len(tile.q_ids), len(tile.c_ids)
    q_extra, c_extra = np.frombuffer(tile.q_extra, "float64"), np.frombuffer(tile.c_extra, "float64")
    q_scale, q_rest, c_scale, c_rest = q_extra[:nq], q_extra[nq:], c_extra[:nc], c_extra[nc:]
    exact32 = tile.q.shape[1] <= 1040  # sums of int8 products below 2^24
    qc, cc = tile.q_codes.astype("float32" if exact32 else "float64"), tile.c_codes.astype("float32" if exact32 else "float64")
    product = (qc @ cc.T).astype("float64")
    with np.errstate(over="ignore", invalid="ignore"):
        q_norm = q_scale * np.sqrt((qc.astype("float64") ** 2).sum(axis=1))
        c_norm = c_scale * np.sqrt((cc.astype("float64") ** 2).sum(axis=1))
        square = q_norm[:, None] ** 2 + c_norm[None, :] ** 2 - 2 * product * q_scale[:, None] * c_scale[None, :]
        distance = np.sqrt(np.maximum(square, 0))
        error = q_rest[:, None] + c_rest[None, :] + 1e-7 * (q_norm[:, None] + c_norm[None, :])
        unsure = ~np.isfinite(distance)  # squares beyond the range of doubles: always computed in full
        upper = np.where(tile.own | unsure, np.inf, distance + error)
        lower = np.where(unsure, -np.inf, distance - error)
        sure = np.partition(upper, k - 1, axis=1)[:, k - 1] if nc >= k else np.full(nq, np.inf)
        sure = np.minimum(sure, known)
        rows, cols = np.nonzero((lower <= sure[:, None]) & ~tile.own)
        total = np.zeros(len(rows))
        for d in range(tile.q.shape[1]):
            total += (tile.q[rows, d] - tile.c[cols, d]) ** 2
        exact = np.sqrt(total)
    starts = np.searchsorted(rows, np.arange(nq + 1))
    for i in range(nq):
        part = slice(starts[i], starts[i + 1])
        for score, vec_id in heapq.nsmallest(k, zip(exact[part].tolist(), tile.c_ids[cols[part]].tolist())):
            yield i, vec_id, score, False
        for j in np.flatnonzero(tile.own[i]).tolist():
            yield i, int(tile.c_ids[j]), 0.0, True


def _searched(queries: DataFrame, candidates: DataFrame, k: int, kind: str) -> DataFrame:
    candidates = without_spare_copies(candidates, k)
    blocks = _tiles(packed(queries, QUERY_BLOCK, kind), packed(candidates, CANDIDATE_BLOCK, kind))
    cells = kind == "cells"
    work, score_type, worst = (tile_by_cells, pa.int64(), -np.inf) if cells else (tile_by_codes, pa.float64(), np.inf)
    block, held_queries = QUERY_BLOCK, HELD_QUERIES

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # by query block: ids, and a heap of the k best of each query as (goodness, -vec_id), goodness growing towards the better
        best: dict[int, tuple[list[int], list[list]]] = {}
        held = 0

        def made(rows: list[tuple]) -> pa.RecordBatch:
            kinds = (pa.int64(), pa.int64(), pa.int64(), score_type, pa.bool_())
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=["query", "query_id", "vec_id", "score", "own"])

        def out() -> Iterator[pa.RecordBatch]:
            for qb, (ids, heaps) in best.items():
                yield made([(qb * block + i, ids[i], -minus, good if cells else -good, False) for i, heap in enumerate(heaps) for good, minus in heap])
            best.clear()

        for batch in batches:
            for at in range(batch.num_rows):
                row = batch.slice(at, 1).to_pylist()[0]
                tile, qb, own = _Tile(row), row["qb"], []
                if qb not in best:
                    if held > held_queries:
                        yield from out()
                        held = 0
                    best[qb] = tile.q_ids.tolist(), [[] for _ in tile.q_ids]
                    held += len(tile.q_ids)
                ids, heaps = best[qb]
                known = np.array([(float(h[0][0]) if cells else -h[0][0]) if len(h) == k else worst for h in heaps])
                for i, vec_id, score, mine in work(tile, k, known):
                    if mine:
                        own.append((qb * block + i, ids[i], vec_id, score, True))
                        continue
                    entry, heap = (score if cells else -score, -vec_id), heaps[i]
                    if len(heap) < k:
                        heapq.heappush(heap, entry)
                    elif entry > heap[0]:
                        heapq.heapreplace(heap, entry)
                if own:
                    yield made(own)
        yield from out()

    columns = ["qb", "dim", *[c for s in ("q_", "") for c in (f"{s}{n}" for n in _BLOCK)]]
    found = blocks.select(*columns).mapInArrow(search, f"query long, query_id long, vec_id long, score {'long' if cells else 'double'}, own boolean")
    order = F.desc("score") if cells else F.asc("score")
    # one of the rows that may be the query's own is left out
    mine = F.row_number().over(Window.partitionBy("query", "own").orderBy("vec_id"))
    others = found.filter("not own").unionByName(found.filter("own").withColumn("place", mine).filter("place > 1").drop("place"))
    rank = F.row_number().over(Window.partitionBy("query").orderBy(order, "vec_id"))
    return others.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def top_inner_products(vectors: DataFrame, queries: DataFrame, k: int = 5, *, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k largest inner products of floor(256 x) vectors, for each query row."""
    q, c = (usable(df, id_col, vector_col, True) for df in (queries, vectors))
    # from 2^45 on, 256 x is a whole number
    whole = F.transform("v", lambda x: F.when(F.abs(x) < 2.0**45, F.floor(x * 256.0).cast("double") / 256.0).otherwise(x))
    return _searched(q.select("vec_id", whole.alias("v")), c.select("vec_id", whole.alias("v")), k, "cells")


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 10, *, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k smallest Euclidean distances, for each query row."""
    q, c = (usable(df, id_col, vector_col, False) for df in (queries, vectors))
    return _searched(q, c, k, "codes")
