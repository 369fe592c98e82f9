"""Brown class-based bigram language model with exchange clustering.

All training words are counted. The first items of the clustering are the `core` most frequent words, one item per surface bucket (ending of
the word, punctuation) for all the rest, and the end of a text; item bigrams are counted over all training texts. Exchange clustering moves
items between classes while the class-bigram likelihood grows. Then every other word that occurs `least` times leaves its bucket: a sweep
over the training texts gathers the classes before and after each word, added up by word in a shuffle, and the word goes to the
class that raises the likelihood most, against the class bigrams at the beginning of the sweep. All sweeps but the last one move the `broadcast_words` most frequent
words only. If the likelihood of the whole doesn't grow, the moves are taken back. Words that occur less often, or never, keep the class of their bucket: a neighbour or two say nothing that held-out texts bear out.
A word's probability is that of its class after the class before it, smoothed by class frequency, times its share of the class; half a
count per word, and one for all unseen words of a class, smooth the shares, so they add up to one.

The `broadcast_words` most frequent words go to the tasks with their counts and classes, a bound set by that parameter. All other words of the
texts meet the table of words (word, c, k: the class) in a join by word; none of these words is frequent, so no key is hot.

Defined results: null and empty texts are scored as the end alone; repeated rows are scored one by one; without training texts each
token has probability one half over one half in the base, and classes are uniform; an empty table gives an empty result; kept columns whose names
are those of the results (RESULTS) are replaced, any other name may be kept.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, replace
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

END = b""  # no word is empty
_PUNCTUATION = b".,;:!?\"')]}"
RESULTS = ("n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")


def tokens_of(text: bytes | None) -> list[bytes]:
    """Words of the text, A-Z lower-cased, without the end."""
    return text.lower().split() if text else []


def bucket_of(word: bytes, buckets: int) -> int:
    """Surface bucket of a word: its last bytes before punctuation, and whether punctuation follows."""
    core = word.rstrip(_PUNCTUATION)
    return zlib.crc32(core[-3:]) % (buckets // 2) * 2 + (len(core) < len(word))


class Items:
    """Item numbers of words: clustered words, then buckets, then the end."""

    def __init__(self, words: list[bytes], clustered: int, buckets: int):
        self.first, self.buckets = min(clustered, len(words)), buckets
        self.end = self.first + buckets
        self.size = self.end + 1
        self.number = {w: i for i, w in enumerate(words)}
        self.item = np.array([i if i < self.first else self.first + bucket_of(w, buckets) for i, w in enumerate(words)], "int64")
        self._seen: dict[bytes, int] = {}

    def of_other(self, word: bytes) -> int:
        """The item of a word that isn't among the known ones."""
        ending = word[-4:]
        found = self._seen.get(ending)
        if found is None:
            found = self.first + bucket_of(word, self.buckets)
            # four bytes say it all where three of them aren't punctuation
            if len(ending.rstrip(_PUNCTUATION)) >= 3:
                if len(self._seen) > 300_000:
                    self._seen.clear()
                self._seen[ending] = found
        return found

    def read(self, tokens: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(numbers of known words or -1, positions of the others, items) of a text."""
        get = self.number.get
        numbers = np.fromiter(map(get, tokens, repeat(-1)), "int64", len(tokens))
        other = np.flatnonzero(numbers < 0)
        items = self.item[numbers] if len(self.item) else np.zeros(len(tokens), "int64")
        if len(other):
            rest = list(map(tokens.__getitem__, other.tolist()))
            known = [self._seen.get(word[-4:]) for word in rest]
            if None in known:
                known = [self.of_other(word) if item is None else item for word, item in zip(rest, known)]
            items[other] = known
        return numbers, other, items


def count_words(texts: DataFrame, held: int = 300_000) -> DataFrame:
    """texts (text binary) -> (word binary, c long), the end included. Each task adds up before it sends, holding `held` words at most."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally: Counter = Counter()

        def out() -> pa.RecordBatch:
            made = pa.RecordBatch.from_arrays([pa.array(list(tally.keys()), pa.binary()), pa.array(list(tally.values()), pa.int64())], names=["word", "n"])
            tally.clear()
            return made

        for batch in batches:
            for text in batch.column(0):
                tally.update(tokens_of(text.as_py()))
                tally[END] += 1
                if len(tally) > held:
                    yield out()
        yield out()

    return texts.select("text").mapInArrow(counted, "word binary, n long").groupBy("word").agg(F.sum("n").alias("c"))


def _log_terms(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def likelihood(between: np.ndarray) -> float:
    """The part of the class-bigram log likelihood that depends on the classes."""
    return float(_log_terms(between).sum() - _log_terms(between.sum(axis=0)).sum() - _log_terms(between.sum(axis=1)).sum())


def moved(out_to: np.ndarray, in_from: np.ndarray, k: np.ndarray, between: np.ndarray) -> np.ndarray:
    """The best class of each word, the other words staying where they are. out_to, in_from: words x classes; k: the classes now.

    The likelihood with a word is compared to that without it, class by class; its share in the rows and columns of other classes is not taken off."""
    classes, lines = len(between), np.arange(len(k))
    gain = np.zeros((len(k), classes))
    for counts, table in ((out_to, between), (in_from, between.T)):
        base = _log_terms(table)
        for i, c in zip(*_by_count(counts)):
            n = counts[i[0], c[0]]
            # by class of the neighbour: what n more there bring to each class
            step = np.ascontiguousarray((_log_terms(table + n) - base).T)
            starts = np.flatnonzero(np.diff(i, prepend=-1))
            gain[i[starts]] += np.add.reduceat(step[c], starts)
            here = table[k[i], c]
            more = 2 * _log_terms(here) - _log_terms(np.maximum(here - n, 0)) - _log_terms(here + n)
            gain[lines, k] += np.bincount(i, more, len(k))
    for counts, total in ((out_to.sum(axis=1), between.sum(axis=1)), (in_from.sum(axis=1), between.sum(axis=0))):
        with_it = _log_terms(total[None, :] + counts[:, None]) - _log_terms(total)[None, :]
        with_it[lines, k] = _log_terms(total[k]) - _log_terms(np.maximum(total[k] - counts, 0))
        gain -= with_it
    gain[:, 0] = -np.inf
    best = gain.argmax(axis=1)
    return np.where(gain[lines, best] > gain[lines, k] + 1e-9, best, k)


def _by_count(counts: np.ndarray) -> tuple[list, list]:
    """(lines, columns) of the entries of a table that isn't zero, by equal values."""
    i, c = np.nonzero(counts)
    value = counts[i, c]
    order = np.argsort(value, kind="stable")
    cuts = np.flatnonzero(np.diff(value[order])) + 1
    return np.split(i[order], cuts) if len(i) else [], np.split(c[order], cuts) if len(i) else []


def exchange(bigrams: np.ndarray, classes: int, sweeps: int = 6) -> np.ndarray:
    """Class of each item, the last item (the end) alone in class 0. bigrams: items x items counts."""
    n = len(bigrams)
    rows, columns = bigrams.sum(axis=1), bigrams.sum(axis=0)
    order = np.argsort(-(rows + columns)[:-1], kind="stable")
    of = np.zeros(n, "int64")
    of[order] = 1 + np.arange(n - 1) % max(1, classes - 1)
    member = np.zeros((n, classes))
    member[np.arange(n), of] = 1
    out_to, in_from = bigrams @ member, bigrams.T @ member  # items x classes
    between = member.T @ out_to
    row_sum, column_sum = member.T @ rows, member.T @ columns

    def f(x):
        return x * np.log(np.maximum(x, 1e-300))

    if classes < 3:
        return of
    for _ in range(sweeps):
        moved = 0
        for i in order.tolist():
            if rows[i] + columns[i] == 0:
                continue
            k, o, v, own = of[i], out_to[i], in_from[i], bigrams[i, i]
            # without i
            o_rest, v_rest = o.copy(), v.copy()
            o_rest[k] -= own
            v_rest[k] -= own
            between[k] -= o_rest
            between[:, k] -= v_rest
            between[k, k] -= own
            row_sum[k] -= rows[i]
            column_sum[k] -= columns[i]
            gain = f(between + o_rest[None, :]) - f(between) + (f(between + v_rest[:, None]) - f(between)).T
            total = gain.sum(axis=1) - np.diag(gain)
            diagonal = np.diag(between)
            total += f(diagonal + o_rest + v_rest + own) - f(diagonal)
            total -= f(row_sum + rows[i]) - f(row_sum) + f(column_sum + columns[i]) - f(column_sum)
            total[0] = -np.inf
            best = int(total.argmax())
            if total[best] <= total[k] + 1e-9:
                best = int(k)
            between[best] += o_rest
            between[:, best] += v_rest
            between[best, best] += own
            row_sum[best] += rows[i]
            column_sum[best] += columns[i]
            if best != k:
                moved += 1
                of[i] = best
                out_to[:, k] -= bigrams[:, i]
                out_to[:, best] += bigrams[:, i]
                in_from[:, k] -= bigrams[i]
                in_from[:, best] += bigrams[i]
        if not moved:
            break
    return of


@dataclass(frozen=True)
class ClassModel:
    """What a scoring task needs; log values to base 10."""

    items: Items
    class_of: np.ndarray  # by item
    word_class: np.ndarray  # by known word
    log_next: np.ndarray  # class x class
    log_room: np.ndarray  # by class: the denominator of its shares
    log_count: np.ndarray  # by known word: log10(c + 0.5)
    end_count: int
    tokens: int
    words: int


def most_frequent(counts: DataFrame, most: int) -> pd.DataFrame:
    """(word, c) of the most frequent words, up to `most`: those above a count that a histogram of 32 steps per doubling gives."""
    words = counts.filter(F.length("word") > 0)
    step = F.floor(F.log2(F.col("c")) * 32).cast("int")
    least, total = None, 0
    for s, n in sorted(words.groupBy(step.alias("s")).count().collect(), reverse=True):
        if total + n > most:
            break
        least, total = s, total + n
    if least is None:
        least = 2**31 - 1
    found = words.filter(step >= least).toPandas()
    found["word"] = [bytes(w) for w in found["word"]]
    return found.sort_values(["c", "word"], ascending=[False, True], ignore_index=True)


#: Occurrences of a word in one part of a task from which its neighbours are sent as counts.
MANY = 128
#: Rows that a task sends at once, words whose moves it weighs at once, and documents that it encodes at once.
ROWS_OUT, WORDS_AT_ONCE, DOCS_AT_ONCE = 20_000, 4096, 1000


def _grouped(number: np.ndarray, around: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(the distinct numbers, where the rows of each one begin and the last one ends, the rows of `around` in that order)."""
    order = np.argsort(number, kind="stable")
    number = number[order]
    starts = np.flatnonzero(np.diff(number, prepend=-1))
    return number[starts], np.append(starts, len(number)), around[order]


def _runs(ends: np.ndarray, rows: np.ndarray) -> pa.Array:
    """Runs of rows as binary values, the rows ends[i] to ends[i + 1] as value i."""
    at = (ends * rows[:1].nbytes).astype("int32")
    return pa.BinaryArray.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer(at.tobytes()), pa.py_buffer(rows.tobytes())])


def neighbours(texts: DataFrame, shared, all_words: bool, held: int = 1_500_000, held_words: int = 400_000) -> DataFrame:
    """Training texts (text binary) -> stored (word, id, pairs, cells, n): the classes around each word beyond the core. shared: a broadcast (Items, classes of items,
    classes of known words, number of classes); the items themselves may stand for classes. pairs: the class before and that after each occurrence; of a word that
    occurs often in a part: cells (class before, or number of classes + class after) and their counts. id: the number of a known word. Rows
    without a word hold the class bigrams of a task: n has how often each class of cells follows class id, as 64-bit counts. all_words: those that aren't among the known ones, too."""

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, class_of, word_class, classes = shared.value
        names, first, kind = pa.array(list(own.number), pa.binary()), own.first, _kind(classes)
        waiting: list[tuple[np.ndarray, np.ndarray]] = []
        steps: list[np.ndarray] = []
        bigrams = np.zeros(classes**2, "int64")
        rare: list[bytes] = []
        sides: list[np.ndarray] = []
        many = 0

        def made(size: int, **columns) -> Iterator[pa.RecordBatch]:
            kinds = {"word": pa.binary(), "id": pa.int32(), "pairs": pa.binary(), "cells": pa.binary(), "n": pa.binary()}
            arrays = [pa.array(columns[name], t) if name in columns else pa.nulls(size, t) for name, t in kinds.items()]
            whole = pa.RecordBatch.from_arrays(arrays, names=list(kinds))
            for at in range(0, size, ROWS_OUT):
                yield whole.slice(at, ROWS_OUT)

        def out() -> Iterator[pa.RecordBatch]:
            if rare:
                words = pa.array(rare, pa.binary()).dictionary_encode()
                _, ends, around = _grouped(words.indices.to_numpy(), np.concatenate(sides))
                yield from made(len(words.dictionary), word=words.dictionary, pairs=_runs(ends, around))
            if waiting:
                np.add(bigrams, np.bincount(np.concatenate(steps), minlength=len(bigrams)), out=bigrams)
                number, ends, around = _grouped(np.concatenate([w[0] for w in waiting]), np.concatenate([w[1] for w in waiting]))
                lengths = np.diff(ends)
                few = lengths <= MANY
                ids = pa.array(number[few])
                yield from made(len(ids), word=names.take(ids), id=ids, pairs=_runs(np.append(0, np.cumsum(lengths[few])), around[np.repeat(few, lengths)]))
                often = np.flatnonzero(~few)
                shifted = np.array([0, classes], "uint16")
                counted = [np.unique(around[ends[i] : ends[i + 1]].astype("uint16") + shifted, return_counts=True) for i in often]
                ids = pa.array(number[often])
                yield from made(len(ids), word=names.take(ids), id=ids, cells=[cells.tobytes() for cells, _ in counted], n=[n.astype("uint32").tobytes() for _, n in counted])
            for held_rows in (rare, sides, waiting, steps):
                held_rows.clear()

        for batch in batches:
            for text in batch.column(0):
                tokens = tokens_of(text.as_py())
                if not tokens:
                    continue
                numbers, other, found = own.read(tokens)
                line = np.zeros(len(tokens) + 2, "int64")
                line[0] = line[-1] = class_of[own.end]
                line[1:-1] = class_of[found]
                known = np.flatnonzero(numbers >= first)
                line[known + 1] = word_class[numbers[known]]
                steps.append((line[:-1] * classes + line[1:]).astype("int32"))
                line = line.astype(kind)
                around = np.column_stack((line[:-2], line[2:]))
                waiting.append((numbers[known].astype("int32"), around[known]))
                if all_words and len(other):
                    rare += map(tokens.__getitem__, other.tolist())
                    sides.append(around[other])
                many += len(tokens)
                if many > held or len(rare) > held_words:
                    yield from out()
                    many = 0
        yield from out()
        table = bigrams.reshape(classes, classes)
        for at in range(0, classes, 256):
            rows = [(a, np.flatnonzero(table[a])) for a in range(at, min(at + 256, classes)) if table[a].any()]
            yield from made(len(rows), id=[a for a, _ in rows], cells=[cells.astype("uint16").tobytes() for _, cells in rows], n=[table[a, cells].tobytes() for a, cells in rows])

    return written(texts.select("text").mapInArrow(gathered, "word binary, id int, pairs binary, cells binary, n binary"), "neighbours")


def _kind(classes: int) -> str:
    return "uint8" if classes <= 256 else "uint16"


def gathered_bigrams(rows: DataFrame, classes: int) -> np.ndarray:
    """The class bigrams in rows of neighbours(): one row per class reaches the driver."""

    def merged(parts: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(classes, "int64")
        for cells, n in zip(parts["cells"], parts["n"]):
            total[np.frombuffer(cells, "uint16")] += np.frombuffer(n, "int64")
        return pd.DataFrame({"id": parts["id"].iloc[:1], "n": [total.tobytes()]})

    found = np.zeros((classes, classes))
    for r in rows.filter("word is null").select("id", "cells", "n").groupBy("id").applyInPandas(merged, "id int, n binary").toLocalIterator():
        found[r["id"]] = np.frombuffer(r["n"], "int64")
    return found


def _flat(column: pa.Array, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """(values of all rows of a binary column in a row, how many each row has)."""
    size = np.dtype(kind).itemsize
    column = pc.fill_null(column.cast(pa.binary()), b"")
    _, ends, values = column.buffers()
    ends = np.frombuffer(ends, "int32", len(column) + 1, column.offset * 4).astype("int64")
    many = int(ends[-1] - ends[0]) // size
    return np.frombuffer(values, kind, many, int(ends[0])) if many else np.empty(0, kind), np.diff(ends) // size


def exchanged(rows: DataFrame, shared, between: np.ndarray, least: int, by_item: bool) -> DataFrame:
    """Rows of neighbours() -> (word, id, c, k): the count and class of each word. shared: as there; between: the class bigrams so far. by_item: the rows were gathered by item. A word
    that occurs `least` times goes to the class that raises the likelihood most, any other keeps the one it has."""
    bigrams = rows.sparkSession.sparkContext.broadcast(between)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, class_of, word_class, classes = shared.value
        width, now = 2 * classes, bigrams.value

        def out(words: list, ids: list, table: np.ndarray) -> pa.RecordBatch:
            numbers, _, found = own.read(words)
            of = class_of[found].astype("int64")
            of[numbers >= 0] = word_class[numbers[numbers >= 0]]
            c = table[:, :classes].sum(axis=1)
            turn = c >= least
            movers = np.flatnonzero(turn)
            for start in range(0, len(movers), WORDS_AT_ONCE):
                some = movers[start : start + WORDS_AT_ONCE]
                of[some] = moved(table[some, classes:], table[some, :classes], of[some], now)
            return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(ids, pa.int32()), pa.array(c.astype("int64")), pa.array(of.astype("int32"))], names=["word", "id", "c", "k"])

        last: tuple | None = None  # the last word so far, which the next batch may go on with
        for batch in batches:
            if not batch.num_rows:
                continue
            word = batch.column(0)
            new = np.concatenate(([True], pc.not_equal(word[1:], word[:-1]).to_numpy(zero_copy_only=False).astype(bool)))
            starts, at = np.flatnonzero(new), np.cumsum(new) - 1
            table = np.zeros(len(starts) * width)
            contexts = own.size if by_item else classes
            sides, lengths = _flat(batch.column(2), _kind(contexts))
            owner = np.repeat(at, lengths // 2) * width
            sides = sides.reshape(-1, 2)
            if by_item:
                sides = class_of[sides]
            table += np.bincount(owner + sides[:, 0], minlength=len(table)) + np.bincount(owner + classes + sides[:, 1], minlength=len(table))
            (cells, lengths), (n, _) = _flat(batch.column(3), "uint16"), _flat(batch.column(4), "uint32")
            if by_item:
                cells = cells // contexts * classes + class_of[cells % contexts]
            table += np.bincount(np.repeat(at, lengths) * width + cells, n, len(table))
            table = table.reshape(len(starts), width)
            words, ids = word.take(pa.array(starts)).to_pylist(), batch.column(1).take(pa.array(starts)).to_pylist()
            if last is not None:
                if words[0] == last[0]:
                    table[0] += last[2]
                else:
                    yield out([last[0]], [last[1]], last[2][None, :])
            last = words[-1], ids[-1], table[-1]
            yield out(words[:-1], ids[:-1], table[:-1])
        if last is not None:
            yield out([last[0]], [last[1]], last[2][None, :])

    return rows.filter("word is not null").repartition("word").sortWithinPartitions("word").mapInArrow(run, "word binary, id int, c long, k int")


def _drafted(texts: DataFrame, core: int, least: int, sweeps: int, buckets: int, classes: int, broadcast_words: int) -> tuple[ClassModel, DataFrame, np.ndarray]:
    """(model without transitions, stored words (word, id, c, k), class bigrams before the words beyond the core moved)."""
    if classes > 256:
        raise ValueError(f"{classes} classes; at most 256")
    spark = texts.sparkSession
    counts = written(count_words(texts), "counts")
    tokens, words, end_count = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*"), F.coalesce(F.sum(F.when(F.length("word") == 0, F.col("c"))), F.lit(0))).first()
    frequent = most_frequent(counts, broadcast_words)
    items = Items(frequent["word"].tolist(), core, buckets)
    # the first sweep gathers items, whose classes its bigrams give
    same = np.arange(items.size)
    around = neighbours(texts, spark.sparkContext.broadcast((items, same, items.item, items.size)), sweeps == 1)
    bigrams = gathered_bigrams(around, items.size)
    class_of = exchange(bigrams, classes)
    member = np.zeros((items.size, classes))
    member[np.arange(items.size), class_of] = 1
    between = now = member.T @ bigrams @ member
    word_class = class_of[items.item] if len(items.item) else np.zeros(0, "int64")
    for sweep in range(sweeps):
        shared = spark.sparkContext.broadcast((items, class_of, word_class, classes))
        if sweep:
            around = neighbours(texts, shared, sweep == sweeps - 1)
            now = gathered_bigrams(around, classes)
        rest = exchanged(around, shared, now, least, sweep == 0)
        if sweep < sweeps - 1:
            word_class = _classes_of(rest, word_class)
    own = [(w, i, int(c), int(class_of[i])) for i, (w, c) in enumerate(zip(frequent["word"][: items.first], frequent["c"]))]
    own += [(END, None, int(end_count), 0)] if end_count else []
    table = written(rest.unionByName(spark.createDataFrame([(bytearray(w), *more) for w, *more in own], rest.schema)), "words")
    word_class = _classes_of(table, word_class)
    room = np.zeros(classes)
    for r in table.filter(F.length("word") > 0).groupBy("k").agg(F.sum(F.col("c") + 0.5).alias("n")).collect():
        room[r["k"]] = r["n"]
    open_classes = np.zeros(classes, bool)
    # where unseen words may go
    open_classes[class_of[items.first : items.end]] = True
    open_classes[0] = end_count == 0
    room += np.where(open_classes, 0.5, 0.0)
    room[0] += end_count + 0.5 * (end_count > 0)
    log_room = np.log10(np.where(room > 0, room, 1.0))
    log_count = np.log10(frequent["c"].to_numpy("float64") + 0.5)
    return ClassModel(items, class_of, word_class, np.zeros((classes, classes)), log_room, log_count, int(end_count), int(tokens), int(words)), table, between


def _classes_of(words: DataFrame, word_class: np.ndarray) -> np.ndarray:
    """word_class with the classes that known words have in a table (id, k): one row per known word, which `broadcast_words` bounds."""
    found = words.filter("id is not null").select("id", "k").toPandas()
    new = word_class.copy()
    new[found["id"].to_numpy("int64")] = found["k"].to_numpy("int64")
    return new


def encoded(docs: DataFrame, model: ClassModel, words: DataFrame, keep: list[str], text_col: str = "text") -> DataFrame:
    """docs -> stored (kept struct, line, n_known, logs): the classes of a text's words as bytes, how many of its tokens, the end among them, are known, and the sum of
    the log10 of their counts, half a count more each."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = F.struct(*[F.col(f"`{c}`") for c in keep]) if keep else F.struct(F.lit(0).alias("none"))
    numbered = docs.select(F.monotonically_increasing_id().alias("row_key"), kept.alias("kept"), F.col(text_col).cast("binary").alias("text"))
    names = ["row_key", "kept", "line", "n_known", "logs", "word", "place"]

    def scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        end_log, end_known, half = float(np.log10(own.end_count + 0.5)), int(own.end_count > 0), float(np.log10(0.5))
        class_of, word_class = own.class_of.astype("uint8"), own.word_class.astype("uint8")
        for batch in (whole.slice(at, DOCS_AT_ONCE) for whole in batches for at in range(0, whole.num_rows, DOCS_AT_ONCE)):
            lines, known, logs, keys, rare, places = [], [], [], [], [], []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(2)):
                tokens = tokens_of(text.as_py())
                numbers, other, found = own.items.read(tokens)
                line, seen = class_of[found], numbers >= 0
                line[seen] = word_class[numbers[seen]]
                lines.append(line.tobytes())
                known.append(len(tokens) - len(other) + end_known)
                logs.append(float(own.log_count[numbers[seen]].sum()) + half * len(other) + end_log)
                keys.append(np.full(len(other), key, "int64"))
                rare += map(tokens.__getitem__, other.tolist())
                places.append(other)
            n, more = batch.num_rows, len(rare)
            first = [pa.array(v + [None] * more, t) for v, t in ((lines, pa.binary()), (known, pa.int64()), (logs, pa.float64()))]
            side = pa.concat_arrays([batch.column(1), pa.nulls(more, batch.column(1).type)])
            words_of = pa.concat_arrays([pa.nulls(n, pa.binary()), pa.array(rare, pa.binary())])
            places_of = pa.concat_arrays([pa.nulls(n, pa.int32()), pa.array(np.concatenate([*places, np.empty(0, "int64")]).astype("int32"))])
            yield pa.RecordBatch.from_arrays([pa.concat_arrays([batch.column(0), pa.array(np.concatenate([*keys, np.empty(0, "int64")]))]), side, *first, words_of, places_of], names=names)

    scan = written(numbered.mapInArrow(scanned, f"row_key long, kept {_quoted(numbered)}, line binary, n_known long, logs double, word binary, place int"), "scan")
    rest = scan.filter("word is not null").select("row_key", "word", "place").join(words.filter("id is null and length(word) > 0").select("word", "c", "k"), "word")
    # a place and its class in one number
    at = F.col("place").cast("long") * 256 + F.col("k")
    rest = rest.groupBy("row_key").agg(F.collect_list(at).alias("rare"), F.count("*").alias("n_rest"), F.sum(F.log10(F.col("c") + 0.5) - F.lit(float(np.log10(0.5)))).alias("log_rest"))
    joined = scan.filter("word is null").select("row_key", "kept", "line", "n_known", "logs").join(rest, "row_key", "left")

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            line, rare = batch.column(1), batch.column(4)
            lengths = pc.binary_length(line).to_numpy(zero_copy_only=False).astype("int64")
            ends = np.concatenate(([0], np.cumsum(lengths)))
            whole = np.frombuffer(b"".join(line.to_pylist()), "uint8").copy()
            many = pc.fill_null(pc.list_value_length(rare), 0).to_numpy(zero_copy_only=False).astype("int64")
            found = pc.list_flatten(rare).to_numpy(zero_copy_only=False).astype("int64")
            whole[np.repeat(ends[:-1], many) + (found >> 8)] = found & 255
            lines = pa.BinaryArray.from_buffers(pa.binary(), len(line), [None, pa.py_buffer(ends.astype("int32").tobytes()), pa.py_buffer(whole.tobytes())])
            yield pa.RecordBatch.from_arrays([batch.column(0), lines, batch.column(2), batch.column(3)], names=["kept", "line", "n_known", "logs"])

    known, logs = F.col("n_known") + F.coalesce("n_rest", F.lit(0)), F.col("logs") + F.coalesce("log_rest", F.lit(0.0))
    whole = joined.select("kept", "line", known.alias("n_known"), logs.alias("logs"), "rare").mapInArrow(placed, f"kept {_quoted(numbered)}, line binary, n_known long, logs double")
    return written(whole, "lines")


def _quoted(df: DataFrame) -> str:
    """The type of the column kept, with quoted field names."""
    return "struct<" + ", ".join(f"`{f.name}`: {f.dataType.simpleString()}" for f in df.schema["kept"].dataType.fields) + ">"


def class_bigrams(lines: DataFrame, classes: int) -> np.ndarray:
    """How often each class follows each other one, texts beginning and ending with class 0. A task sends one row per cell of the table."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(classes * classes, "int64")
        for batch in batches:
            # the end of a text is the beginning of the next one
            parts = [b"\0".join([b"", *batch.column(0).to_pylist(), b""])] if batch.num_rows else []
            for part in parts:
                line = np.frombuffer(part, "uint8").astype("int64")
                total += np.bincount(line[:-1] * classes + line[1:], minlength=len(total))
        cells = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(cells), pa.array(total[cells])], names=["cell", "n"])

    found = np.zeros(classes * classes)
    for r in lines.select("line").mapInArrow(counted, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
        found[r["cell"]] = r["n"]
    return found.reshape(classes, classes)


def _finished(draft: ClassModel, between: np.ndarray, prior: float) -> ClassModel:
    share = (between.sum(axis=0) + 1) / (between.sum() + len(between))
    return replace(draft, log_next=np.log10((between + prior * share[None, :]) / (between.sum(axis=1)[:, None] + prior)))


#: More often than any word occurs.
NEVER = 2**62


def _fitted(docs: DataFrame, train: Column | None, keep: list[str], text_col: str, clustered: int | None, core: int, least: int, sweeps: int, buckets: int, classes: int, broadcast_words: int, prior: float) -> tuple[ClassModel, DataFrame, DataFrame]:
    """(model, words, encoded docs). train: which rows of docs to learn from; they are read by column."""
    marked = docs.withColumn("train_row", F.lit(True) if train is None else F.coalesce(train, F.lit(False)))
    texts = marked.filter("train_row").select(F.col(text_col).cast("binary").alias("text"))
    core, least, sweeps = (core, least, sweeps) if clustered is None else (clustered, NEVER, 1)
    while True:
        draft, words, before = _drafted(texts, core, least, sweeps, buckets, classes, broadcast_words)
        lines = encoded(marked, draft, words, [*keep, "train_row"], text_col)
        between = class_bigrams(lines.filter("kept.train_row"), classes)
        if least == NEVER or likelihood(between) > likelihood(before) or not before.any():
            return _finished(draft, between, prior), words, lines
        least, sweeps = NEVER, 1  # the exchange of the words beyond the core is taken back


def fit(texts: DataFrame, *, clustered: int | None = None, core: int = 1000, least: int = 2, sweeps: int = 2, buckets: int = 256, classes: int = 64, broadcast_words: int = 131_072, prior: float = 5.0) -> tuple[ClassModel, DataFrame]:
    """(model, words table). texts: the training texts, as column text binary. clustered: so many of the most frequent words are exchanged
    and all others have the class of their bucket; by default every word that occurs `least` times is exchanged, the first `core` of them before the rest, in `sweeps` sweeps."""
    return _fitted(texts, None, [], "text", clustered, core, least, sweeps, buckets, classes, broadcast_words, prior)[:2]


def _scored(lines: DataFrame, model: ClassModel, keep: list[str]) -> DataFrame:
    """Encoded docs -> keep, RESULTS."""
    shared = lines.sparkSession.sparkContext.broadcast((model.log_next, model.log_room))

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        log_next, log_room = shared.value
        flat, classes = (log_next - log_room[None, :]).ravel(), len(log_room)
        for lines in batches:
            sums = []
            for text in lines:
                line = np.frombuffer(b"\0" + text.as_py() + b"\0", "uint8").astype("int64")
                sums.append(float(flat[line[:-1] * classes + line[1:]].sum()))
            yield pa.array(sums, pa.float64())

    room = float(np.log10(model.tokens + 0.5 * (model.words + 1)))
    rows = lines.select("kept", (F.length("line") + 1).cast("long").alias("n_tokens"), "n_known", "logs", F.arrow_udf(run, "double")("line").alias("by_class"))
    total = F.col("logs") + F.col("by_class")
    own = [F.col(f"kept.`{c}`").alias(c) for c in keep if c not in RESULTS]
    return rows.select(*own, "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), (F.col("logs") - F.col("n_tokens") * room).alias("base_score"), total.alias("score"), F.pow(F.lit(10.0), -total / F.col("n_tokens")).alias("perplexity"))


def score(docs: DataFrame, model: ClassModel, words: DataFrame, *, keep: list[str], text_col: str = "text") -> DataFrame:
    """docs (columns `keep` stay) with RESULTS."""
    return _scored(encoded(docs, model, words, keep, text_col), model, keep)


def fit_and_score(docs: DataFrame, train: Column, *, keep: list[str], text_col: str = "text", clustered: int | None = None, core: int = 1000, least: int = 2, sweeps: int = 2, buckets: int = 256, classes: int = 64, broadcast_words: int = 131_072, prior: float = 5.0) -> DataFrame:
    """docs (columns `keep` stay) with RESULTS, by a model of the rows that `train` holds for: as fit() and score(), but texts are encoded once."""
    model, _, lines = _fitted(docs, train, keep, text_col, clustered, core, least, sweeps, buckets, classes, broadcast_words, prior)
    return _scored(lines, model, keep)
