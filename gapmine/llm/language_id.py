"""Language identification by compression.

Per language, a raw-content zstandard dictionary is filled from a bounded, hash-drawn sample of labelled texts. A text is
normalised (lower case, runs of non-letters to one space), cut into blocks that together cover all of it, and compressed with
each dictionary; the language with the fewest bytes wins. Blocks end in a run of spaces, the same for all: zstandard stores
short inputs uncompressed where too little is gained, and would show no difference. A text whose winner leads by less than
`min_margin` bytes per input byte is rejected.

The sample is drawn with the probability sample_docs / (labelled texts of the language), so about `sample_docs` slices of
`slice_chars` characters of each language reach the driver, whatever the size of the table; every text is then judged whole.

Defined results: null texts and texts without a letter are `und` with score 0 and rejected; repeated rows are judged one by
one and alike; equal sizes go to the language with more labelled texts and are rejected; without any labelled text all rows are `und`.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import pandas as pd
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import unit_hash

UNKNOWN = "und"
MAX_LANGUAGES = 512
PAD = b" " * 128
_NOT_LETTERS = re.compile(r"[\W\d_]+")


def normalise(text: str) -> bytes:
    return _NOT_LETTERS.sub(" ", text.lower()).strip().encode("utf-8", "replace")


def has_letter(text: str) -> bool:
    return any(c.isalpha() for c in text)


@dataclass(frozen=True)
class LanguageModel:
    """languages: (name, dictionary bytes), the most frequent first."""

    languages: tuple[tuple[str, bytes], ...]
    level: int = 9
    block: int = 8192

    def coders(self) -> list[tuple[str, zstandard.ZstdCompressor]]:
        made = []
        for name, content in self.languages:
            shared = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            shared.precompute_compress(level=self.level)
            made.append((name, zstandard.ZstdCompressor(level=self.level, dict_data=shared, write_content_size=False, write_checksum=False, write_dict_id=False)))
        return made

    def judge(self, text: str | None, coders: list[tuple[str, zstandard.ZstdCompressor]]) -> tuple[str, float, float]:
        """(language, score in 0..1, lead over the second in compressed bytes per byte)."""
        if text is None or not coders or not has_letter(text):
            return UNKNOWN, 0.0, 0.0
        body = normalise(text)
        if not body:
            return UNKNOWN, 0.0, 0.0
        blocks = [body[i : i + self.block] + PAD for i in range(0, len(body), self.block)]
        sizes = sorted((sum(len(coder.compress(b)) for b in blocks), k, name) for k, (name, coder) in enumerate(coders))
        if len(sizes) == 1:
            return sizes[0][2], 1.0, 1.0
        lead = (sizes[1][0] - sizes[0][0]) / len(body)
        return sizes[0][2], 1.0 - (sizes[0][0] / max(1, sizes[1][0])) ** 4, lead


def fit(labelled: DataFrame, *, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", sample_docs: int = 300, slice_chars: int = 600, dictionary_bytes: int = 65536, seed: int = 5, level: int = 9, block: int = 8192) -> LanguageModel:
    """Learn from rows with text and language. sample_docs, slice_chars and dictionary_bytes bound what is drawn per language."""
    known = labelled.filter(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull() & (F.col(lang_col) != UNKNOWN))
    counts = {r[0]: r[1] for r in known.groupBy(lang_col).count().limit(MAX_LANGUAGES + 1).collect()}
    if len(counts) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not counts:
        return LanguageModel((), level, block)
    draw = unit_hash(F.col(id_col), seed)
    chance: Column = F.lit(0.0)
    for name, n in counts.items():
        chance = F.when(F.col(lang_col) == name, F.lit(min(1.0, sample_docs / n))).otherwise(chance)
    most = F.greatest(F.length(text_col) - slice_chars, F.lit(0))
    at = F.floor(unit_hash(F.col(id_col), seed + 1) * (most + 1)).cast("int") + 1
    rows = known.filter(draw < chance).select(F.col(lang_col).alias("l"), draw.alias("u"), F.substring(F.col(text_col), at, F.lit(slice_chars)).alias("t")).collect()
    made = []
    for name in sorted(counts, key=lambda c: (-counts[c], c)):
        slices = dict.fromkeys(normalise(r["t"]) for r in sorted((r for r in rows if r["l"] == name), key=lambda r: (r["u"], r["t"])))
        content = b" ".join(s for s in slices if s)[:dictionary_bytes]
        if len(content) >= 8:
            made.append((name, content))
    return LanguageModel(tuple(made), level, block)


def identify(docs: DataFrame, model: LanguageModel, *, text_col: str = "text", min_margin: float = 0.0005) -> DataFrame:
    """docs with lang_pred, score, lead, rejected. Columns of docs that have these names are replaced."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("lang_pred string, score double, lead double")
    def judged(texts: pd.Series) -> pd.DataFrame:
        own = shared.value
        coders = own.coders()
        return pd.DataFrame([own.judge(t, coders) for t in texts], columns=["lang_pred", "score", "lead"])

    kept = docs.drop("lang_pred", "score", "lead", "rejected", "language_found")
    out = kept.withColumn("language_found", judged(F.col(text_col))).select(*kept.columns, "language_found.*")
    return out.withColumn("rejected", (F.col("lang_pred") == UNKNOWN) | (F.col("lead") < min_margin))
