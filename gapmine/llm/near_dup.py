"""Near-duplicate detection with HyperMinHash sketches, banding and exact confirmation.

1. Rows are stored with a number of their own; links, labels and drops go by it, never by the id, which may repeat or be null.
   Each text becomes the set of its hashed word shingles. Rows with equal sets form a class; the row with the smallest id
   represents it, so groups of exact copies, however large, cost one representative.
2. The sketch splits the hashes over buckets and keeps, per bucket, the leading-zero count and the first mantissa bits of the
   smallest hash: 16 bits. Empty buckets borrow from others by a fixed probing order, for short texts.
3. Bands of registers are hashed; representatives that share a band meet in a bucket.
4. In a few rounds over the bands, buckets that still hold several components are confirmed. Large buckets are split into
   tiles, pairs of chunks, so no task holds an unbounded group. A tile first reads the stored registers of its members: their agreement,
   corrected for register collisions, estimates Jaccard for every pair, and members that no pair may bring to the threshold go (six
   standard errors are allowed). Only then are texts read, of the members left; pairs are confirmed on full sets, and spanning links returned.
5. Links are contracted into components between rounds.

Shingles are compared by 64-bit hashes of 64-bit word hashes. A pair at the threshold itself is missed with a probability of
about (1 - t^rows)^bands: 2e-9 at 0.85 and 3e-6 at 0.8 with 42 bands of 6.

Defined results: null and empty texts have no shingles and are linked with nothing; texts with fewer words than a shingle
count as one shingle; repeated rows are copies of each other; rows of one id with different texts are judged apart; rows with a null id
are reported with a null component unless a copy has an id; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small, unused, written
from .components import components

BUCKET_BITS, MANTISSA_BITS = 8, 10
BUCKETS = 1 << BUCKET_BITS
EMPTY = np.uint16(0xFFFF)
BANDS, ROWS = 42, 6
#: Bands taken in each round of confirmation.
ROUNDS = ((0, 1), (1, 6), (6, BANDS))
CHUNK_DOCS, CHUNK_SHINGLES = 512, 2_000_000
ROW = "near_dup_row"
_P1, _P2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P1
    return h ^ (h >> np.uint64(32))


class Shingler:
    """Sorted distinct shingle hashes of a text; word hashes are kept for reuse, up to a bound."""

    def __init__(self, words: int, kept: int = 400_000):
        self.words, self.kept, self.known = words, kept, {}

    def __call__(self, text: bytes | None) -> np.ndarray:
        tokens = text.lower().split() if text else []
        if not tokens:
            return np.empty(0, "uint64")
        known, hashed = self.known, xxhash.xxh3_64_intdigest
        if len(known) > self.kept:
            known.clear()
        out = np.empty(len(tokens), "uint64")
        for i, t in enumerate(tokens):
            h = known.get(t)
            if h is None:
                h = known[t] = hashed(t)
            out[i] = h
        width = min(self.words, len(tokens))
        total = np.full(len(out) - width + 1, width, "uint64")
        for j in range(width):
            total = total * _P1 + out[j : len(out) - width + 1 + j]
        return np.unique(_mixed(total))


def registers(shingles: np.ndarray) -> np.ndarray:
    """16 bits per bucket: leading zeros and mantissa of the bucket's smallest hash; EMPTY without one."""
    found = np.full(BUCKETS, EMPTY, "uint16")
    if len(shingles):
        at = (shingles >> np.uint64(64 - BUCKET_BITS)).astype("int64")
        first = np.flatnonzero(np.concatenate(([True], at[1:] != at[:-1])))
        rest = shingles[first] << np.uint64(BUCKET_BITS)
        zeros = 53 - np.frexp((rest >> np.uint64(11)).astype("float64"))[1].astype("int64")
        mantissa = (rest << (zeros + 1).astype("uint64")) >> np.uint64(64 - MANTISSA_BITS)
        found[at[first]] = (zeros << MANTISSA_BITS).astype("uint16") | mantissa.astype("uint16")
    return found


_PROBES = (_mixed(np.arange(BUCKETS * 48, dtype="uint64") * _P1 + _P2) % np.uint64(BUCKETS)).astype("int64").reshape(48, BUCKETS)


def filled(found: np.ndarray) -> np.ndarray:
    """Registers where each empty bucket has the value of the first full one in its probing order."""
    found = found.copy()
    full = found != EMPTY
    if full.all() or not full.any():
        return found
    source, empty = found.copy(), np.flatnonzero(~full)
    for probe in _PROBES:
        to = probe[empty]
        ok = full[to]
        found[empty[ok]] = source[to[ok]]
        empty = empty[~ok]
        if not len(empty):
            return found
    there = np.flatnonzero(full)
    found[empty] = source[there[np.searchsorted(there, empty) % len(there)]]
    return found


#: The last bits of a band's key are its number.
BAND_MASK = 63


def band_keys(found: np.ndarray) -> np.ndarray:
    rows = filled(found)[: BANDS * ROWS].reshape(BANDS, ROWS).astype("uint64")
    band = np.arange(BANDS, dtype="uint64")
    total = band + np.uint64(1)
    for j in range(ROWS):
        total = total * _P1 + rows[:, j] + np.uint64(1)
    return (_mixed(total) & ~np.uint64(BAND_MASK) | band).view("int64")


def estimated(a: np.ndarray, b: np.ndarray) -> tuple[float, int]:
    """(Jaccard estimate, buckets used) of two sketches; agreement by chance, of differing hashes with equal leading zeros and mantissa, is taken off."""
    used = (a != EMPTY) | (b != EMPTY)
    n = int(used.sum())
    if not n:
        return 0.0, 0
    same = int(((a == b) & used).sum())
    chance = 2.0**-MANTISSA_BITS / 3  # sum over z of 4^-(z+1), times the mantissa's share
    return max(0.0, (same - n * chance) / (n * (1 - chance))), n


def signatures(docs: DataFrame, row: str, words: int, id_col: str, text_col: str) -> DataFrame:
    """docs, numbered by the column `row` -> (row, doc_id, n_shingles, digest, registers, bands)."""

    def signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle = Shingler(words)
        for batch in batches:
            sizes, digests, sketches, keys = [], [], [], []
            for text in batch.column(2):
                own = shingle(text.as_py())
                sizes.append(len(own))
                digests.append(xxhash.xxh3_128_digest(own.tobytes()) if len(own) else None)
                found = registers(own)
                sketches.append(found.tobytes() if len(own) else None)
                keys.append(band_keys(found) if len(own) else np.empty(0, "int64"))
            ends = np.concatenate(([0], np.cumsum([len(k) for k in keys]))).astype("int32")
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(keys) if keys else np.empty(0, "int64")))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(sketches, pa.binary()), lists], names=["row", "doc_id", "n_shingles", "digest", "registers", "bands"])

    rows = docs.select(F.col(row).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    return rows.mapInArrow(signed, "row long, doc_id long, n_shingles long, digest binary, registers binary, bands array<long>")


class _Groups:
    """Union-find over the labels of a tile."""

    def __init__(self):
        self.up: dict = {}

    def top(self, x):
        up = self.up
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, x, y) -> bool:
        x, y = self.top(x), self.top(y)
        if x == y:
            return False
        self.up[max(x, y)] = min(x, y)
        return True


def _shared_counts(sets: list[np.ndarray], width: int = 4096) -> np.ndarray:
    """Sizes of all pairwise intersections, by products of 0/1 blocks."""
    values, inverse = np.unique(np.concatenate(sets), return_inverse=True)
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    order = np.argsort(inverse, kind="stable")
    inverse, owner = inverse[order], owner[order]
    total = np.zeros((len(sets), len(sets)), "float64")
    for start in range(0, len(values), width):
        lo, hi = np.searchsorted(inverse, (start, start + width))
        block = np.zeros((len(sets), width), "float32")
        block[owner[lo:hi], inverse[lo:hi] - start] = 1
        total += block @ block.T
    return total


def hopeful(labels: np.ndarray, sides: np.ndarray, sizes: np.ndarray, sketches: np.ndarray, percent: int) -> np.ndarray:
    """Which members of a tile have a partner, of another label and on another side, that may reach the threshold by size and by the estimate."""
    out = np.zeros(len(labels), bool)
    chance = 2.0**-MANTISSA_BITS / 3
    for i in range(len(labels) - 1):
        rest = slice(i + 1, None)
        fits = (labels[rest] != labels[i]) & ((sides[rest] != sides[i]) | (sides[i] == 0)) & (100 * np.minimum(sizes[rest], sizes[i]) >= percent * np.maximum(sizes[rest], sizes[i]))
        others = i + 1 + np.flatnonzero(fits)
        if not len(others):
            continue
        a, b = sketches[i], sketches[others]
        used = (a != EMPTY) | (b != EMPTY)
        n = np.maximum(used.sum(axis=1), 1)
        guess = (((a == b) & used).sum(axis=1) - n * chance) / (n * (1 - chance))
        found = others[guess >= percent / 100 - 6 * 0.5 / np.sqrt(n)]
        out[found] = True
        out[i] |= len(found) > 0
    return out


def links_of(labels: list, sides: list[int], sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Spanning links between the labels of one tile. percent: the threshold on Jaccard, in hundredths.

    sides: 0 for a tile with one chunk, else 1 and 2 for its two chunks, of which only pairs across are tried."""
    groups, out, n = _Groups(), [], len(sets)
    if len({groups.top(x) for x in labels}) < 2:
        return out
    shared = _shared_counts(sets) if n > 24 else None
    for i in range(n):
        for j in range(i + 1, n):
            if sides[i] == sides[j] != 0 or groups.top(labels[i]) == groups.top(labels[j]):
                continue
            a, b = len(sets[i]), len(sets[j])
            if 100 * min(a, b) < percent * max(a, b):
                continue
            both = len(np.intersect1d(sets[i], sets[j], assume_unique=True)) if shared is None else int(shared[i, j])
            if 100 * both >= percent * (a + b - both) and groups.join(labels[i], labels[j]):
                out.append((labels[i], labels[j]))
    return out


#: Bytes of a tile's row, as an upper bound: tile, side, representative, component, and what a hash table adds.
TILE_BYTES, ID_BYTES = 80, 24


def _dealt(tiles: DataFrame, held: DataFrame) -> DataFrame:
    """Stored tiles (tile, side, rep, comp) with what is held by rep, tile by tile. Small tiles' rows are broadcast, so that what is held is shuffled once, by tile."""
    return small(tiles, TILE_BYTES).join(held, "rep").repartition("tile").sortWithinPartitions("tile")


def _by_tile(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple]]]:
    """(tile, rows without the tile) of batches whose first column is the tile."""
    current, held = None, []
    for batch in batches:
        for tile, *row in zip(*(c.to_pylist() for c in batch.columns)):
            if tile != current:
                if held:
                    yield current, held
                current, held = tile, []
            held.append(tuple(row))
    if held:
        yield current, held


def _round(buckets: DataFrame, labels: DataFrame, sketches: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Links (u, v) between components that share buckets of these bands. labels: rep, comp, n_shingles."""
    members = buckets.join(labels, "rep")
    tally = members.groupBy("key").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("weight"), F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.sum(F.xxhash64("rep") % 1_000_000_007).alias("s1"), F.sum(F.xxhash64("rep", "rep") % 998_244_353).alias("s2"))
    # one of the buckets with the same members is enough
    tally = tally.filter("lo <> hi").groupBy("n", "weight", "s1", "s2").agg(F.min("key").alias("key"))
    chunks = F.greatest(F.ceil(F.col("n") / CHUNK_DOCS), F.ceil(F.col("weight") / CHUNK_SHINGLES)).cast("int")
    tiles = members.select("key", "rep", "comp").join(tally.select("key", chunks.alias("chunks")), "key")
    mine = F.pmod(F.xxhash64("rep", F.lit(3)), F.col("chunks")).cast("int")
    tiles = tiles.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    low, high = F.least("mine", "other"), F.greatest("mine", "other")
    side = F.when(low == high, 0).when(F.col("mine") == low, 1).otherwise(2)
    tiles = written(tiles.select(F.xxhash64("key", low, high).alias("tile"), side.alias("side"), "rep", "comp"), "tiles")

    def estimates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for tile, held in _by_tile(batches):
            sides, reps, comps, sizes = (np.array([h[k] for h in held], "int64") for k in range(4))
            left = hopeful(comps, sides, sizes, np.stack([np.frombuffer(h[4], "uint16") for h in held]), percent)
            columns = [np.full(int(left.sum()), tile, "int64"), sides[left].astype("int32"), reps[left], comps[left]]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["tile", "side", "rep", "comp"])

    near = _dealt(tiles, sketches).select("tile", "side", "rep", "comp", "n_shingles", "registers").mapInArrow(estimates, "tile long, side int, rep long, comp long")
    near = written(near, "hopeful")

    def confirmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingle = Shingler(words)
        for _, held in _by_tile(batches):
            found = links_of([h[1] for h in held], [h[0] for h in held], [shingle(h[2]) for h in held], percent) if len(held) > 1 else []
            yield pa.RecordBatch.from_arrays([pa.array([f[k] for f in found], pa.int64()) for k in (0, 1)], names=["u", "v"])

    return _dealt(near, texts).select("tile", "side", "comp", "text").mapInArrow(confirmed, "u long, v long")


def _numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """(docs stored with a number of each row, so that every later read sees the same one; the name of its column)."""
    name = unused(docs.columns, ROW)
    return written(docs.withColumn(name, F.monotonically_increasing_id()), "rows"), name


def _judged(docs: DataFrame, row: str, words: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    """(row, doc_id, n_shingles, component_id, kept) of numbered docs."""
    signed = written(signatures(docs, row, words, id_col, text_col), "signatures")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))
    classes = written(signed.filter("digest is not null").groupBy("digest").agg(first.alias("first")).withColumn("rep", F.col("first.row")), "classes")
    first_rows = written(classes.select("rep"), "representatives")
    banded = signed.filter("digest is not null").select(F.col("row").alias("rep"), "bands").join(small(first_rows, ID_BYTES), "rep", "left_semi")
    rows = banded.select(F.explode("bands").alias("key"), "rep").repartition("key")
    met = rows.groupBy("key").agg(F.min("rep").alias("a"), F.max("rep").alias("b")).filter("a <> b").select("key")
    buckets = written(rows.join(met, "key").select("key", "rep"), "buckets")
    known = written(buckets.select("rep").distinct(), "known")
    few = small(known, ID_BYTES)
    sketches = written(signed.select(F.col("row").alias("rep"), "n_shingles", "registers").join(few, "rep", "left_semi"), "sketches")
    texts = written(docs.select(F.col(row).alias("rep"), F.col(text_col).cast("binary").alias("text")).join(few, "rep", "left_semi"), "texts")
    labels = written(sketches.select("rep", F.col("rep").alias("comp"), "n_shingles"), "labels")
    band = F.col("key").bitwiseAND(F.lit(BAND_MASK).cast("long"))
    for lo, hi in ROUNDS:
        links = _round(buckets.filter((band >= lo) & (band < hi)), labels, sketches, texts, words, percent)
        joined = written(components(links), "joined")
        moved = labels.join(small(joined, 2 * ID_BYTES), labels["comp"] == joined["node"], "left")
        labels = written(moved.select("rep", F.coalesce("component", "comp").alias("comp"), "n_shingles"), "labels")
    # each class with the first row of its component, by id
    reached = classes.join(labels, "rep", "left").select("digest", "first", F.coalesce("comp", "rep").alias("comp"))
    best = reached.groupBy("comp").agg(F.min("first").alias("best"))
    known = reached.join(best, "comp").select("digest", "best")
    out = signed.select("row", "doc_id", "n_shingles", "digest").join(known, "digest", "left")
    alone = F.col("digest").isNull()
    return out.select("row", "doc_id", "n_shingles", F.when(alone, F.col("doc_id")).otherwise(F.col("best.doc_id")).alias("component_id"), (alone | (F.col("row") == F.col("best.row"))).alias("kept"))


def near_duplicates(docs: DataFrame, *, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id (smallest id reachable), kept (one row of each component, with that id)."""
    return _judged(*_numbered(docs.select(id_col, text_col)), words, percent, id_col, text_col).drop("row")


def drop_near_duplicates(docs: DataFrame, *, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of each group of near-duplicates, the one with the smallest id."""
    rows, row = _numbered(docs)
    gone = written(_judged(rows, row, words, percent, id_col, text_col).filter(~F.col("kept")).select(F.col("row").alias(row)), "gone")
    return rows.join(small(gone, ID_BYTES), row, "left_anti").drop(row)
