"""Best-fit packing of tokenised documents into sequences of a fixed number of tokens.

Documents become token ids with a public byte-level vocabulary, then an end id. Longer documents are cut into full pieces, the
first piece takes what is left over. Pieces go in a hashed order through a bounded-space online best-fit: at most `open_bins`
bins are open; a bitset keyed by free space finds the tightest bin that holds a piece; when a new bin would be one too many,
the fullest closes first. Packing tasks are as many as the pieces ask for, so that the few unfilled bins at the end of each
task stay a small share.

Ids are those of the tokenizers file beside the vocabulary's rank file. Texts are read with tiktoken by the rank file, which gives the
same ids about five times faster, but for two kinds of text that go to tokenizers itself: those that hold an added token of
that file, which is one id there, and those where white space fills a whole block of BLANK_BLOCK characters, as splitting very
long runs needs more stack than tiktoken has. Tests hold both against each other.

Defined results: null texts count as empty and give one piece, the end id alone; repeated rows are packed as rows of their
own; very long texts are tokenised whole; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from functools import lru_cache
from pathlib import Path

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

#: The split pattern of the public byte-level vocabulary.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
END_ID = 0
BLANK_BLOCK = 1000
PIECES = "row_key long, doc_id long, piece int, start long, length long, ids_crc32 long"


def vocabulary_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    from gapmine import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


@lru_cache(maxsize=2)
def encoder(path: str):
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    return tiktoken.Encoding("byte-level", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})


@lru_cache(maxsize=2)
def tokenizer(path: str) -> tuple:
    """(tokenizer of the file beside the rank file, its added tokens)."""
    from tokenizers import Tokenizer

    own = Tokenizer.from_file(str(Path(path).with_suffix(".json")))
    return own, tuple(t.content for t in own.get_added_tokens_decoder().values())


def has_blank_block(text: str) -> bool:
    return any(text[i : i + BLANK_BLOCK].isspace() for i in range(0, len(text) - BLANK_BLOCK + 1, BLANK_BLOCK))


def token_ids(text: str | None, path: str, end_id: int = END_ID) -> np.ndarray:
    text = text or ""
    own, added = tokenizer(path)
    if any(t in text for t in added) or has_blank_block(text):
        ids = own.encode(text, add_special_tokens=False).ids
    else:
        ids = encoder(path).encode_ordinary(text)
    ids.append(end_id)
    return np.asarray(ids, dtype="<u4")


def cut(n: int, most: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of n tokens; only the first may be shorter."""
    first = (n - 1) % most + 1
    return [(0, first), *((at, most) for at in range(first, n, most))]


class OpenBins:
    """At most `limit` open bins, found by free space through one bitset; bit f is set while a bin with f free tokens is open."""

    def __init__(self, size: int, limit: int):
        self.size, self.limit, self.open = size, limit, 0
        self.bits, self.by_free = 0, [[] for _ in range(size + 1)]
        self.made = 0

    def _take(self, free: int) -> int:
        bins = self.by_free[free]
        found = bins.pop()
        if not bins:
            self.bits &= ~(1 << free)
        self.open -= 1
        return found

    def place(self, length: int) -> tuple[int, int]:
        """(bin, offset) for a piece of this length."""
        fitting = self.bits >> length
        if fitting:
            free = (fitting & -fitting).bit_length() - 1 + length
            at = self._take(free)
        else:
            if self.open >= self.limit and length < self.size:
                self._take((self.bits & -self.bits).bit_length() - 1)  # the fullest closes
            free, at = self.size, self.made
            self.made += 1
        left = free - length
        if left:
            self.by_free[left].append(at)
            self.bits |= 1 << left
            self.open += 1
        return at, self.size - free


def pieces_of(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", most: int = 2048, path: str | None = None) -> DataFrame:
    """One row per piece: row_key (one per input row), doc_id, piece, start, length, ids_crc32."""
    path = path or vocabulary_path()

    def tokenised(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
            out: list[list] = [[], [], [], [], [], []]
            for key, doc, text in zip(keys, ids, texts):
                tokens = token_ids(text.as_py(), path)
                for k, (start, length) in enumerate(cut(len(tokens), most)):
                    for column, value in zip(out, (key, doc, k, start, length, zlib.crc32(tokens[start : start + length].tobytes()))):
                        column.append(value)
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            names = ["row_key", "doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=names)

    rows = docs.select(F.monotonically_increasing_id().alias("row_key"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(tokenised, PIECES)


def pack(pieces: DataFrame, *, size: int = 2048, open_bins: int = 512, pieces_per_task: int = 200_000) -> DataFrame:
    """pieces with sequence_id and offset. pieces must be stored (it is read for its count and then packed)."""
    tasks = max(1, -(-pieces.count() // pieces_per_task))
    order = F.xxhash64("doc_id", "piece", "row_key")

    def packed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bins, base = OpenBins(size, open_bins), TaskContext.get().partitionId() << 36
        for rows in batches:
            placed = [bins.place(n) for n in rows["length"].tolist()]
            rows["sequence_id"] = np.array([p[0] for p in placed], dtype="int64") + base
            rows["offset"] = np.array([p[1] for p in placed], dtype="int64")
            yield rows

    dealt = pieces.withColumn("pack_order", order).repartition(tasks, "pack_order").sortWithinPartitions("pack_order", "doc_id", "piece", "row_key").drop("pack_order")
    return dealt.mapInPandas(packed, f"{PIECES}, sequence_id long, offset long").drop("row_key")


def pack_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", size: int = 2048, open_bins: int = 512, pieces_per_task: int = 200_000, path: str | None = None) -> DataFrame:
    """docs -> (doc_id, piece, start, length, ids_crc32, sequence_id, offset)."""
    pieces = written(pieces_of(docs, id_col=id_col, text_col=text_col, most=size, path=path), "pieces")
    return pack(pieces, size=size, open_bins=open_bins, pieces_per_task=pieces_per_task)
