"""Registered queries of the training-data operators, and the pipeline against a plain version."""

from __future__ import annotations

import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from gapmine.llm import html_text, language_id, mixing, oracles, packing
from gapmine.llm.queries import QUERIES
from tests.llm.test_operators import components_of


@pytest.mark.parametrize("name", sorted(oracles.ORACLES))
def test_agrees_with_sql(name, spark, sf_dir, agree):
    agree(QUERIES[name](spark, sf_dir), oracles.ORACLES[name])


def test_language_held_out_accuracy(spark, sf_dir):
    found = QUERIES["op1_language_id"](spark, sf_dir)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang")
    rows = found.join(docs, "doc_id").collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    held = [r for r in rows if r["held_out"] and r["lang"]]
    assert sum(r["lang"] == r["lang_pred"] for r in held) / len(held) >= 0.95


def test_class_model_beats_the_base(spark, sf_dir):
    rows = QUERIES["op4_class_lm"](spark, sf_dir).collect()
    held = [r for r in rows if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)


def test_pages_are_extracted_alike_one_by_one(spark, sf_dir):
    got = {r["page_id"]: r for r in QUERIES["op6_html_extraction"](spark, sf_dir).collect()}
    for r in spark.read.parquet(f"{sf_dir}/pages.parquet").collect():
        want = html_text.texts_of([r["html"]], html_text.trained())[0]
        assert got[r["page_id"]]["text"] == want and got[r["page_id"]]["n_chars"] == len(want)


def test_packing_covers_all_tokens(spark, sf_dir):
    rows = QUERIES["op10_best_fit_packing"](spark, sf_dir).collect()
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    total = Counter()
    for r in rows:
        total[r["doc_id"]] += r["length"]
    assert total == {i: len(packing.token_ids(t, packing.vocabulary_path())) for i, t in docs.items()}
    filled = Counter()
    for r in rows:
        filled[r["sequence_id"]] += r["length"]
    assert max(filled.values()) <= 2048 and sum(filled.values()) / (2048 * len(filled)) > 0.93


def test_pipeline_equals_a_plain_version(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = language_id.fit(docs)
    coders = model.coders()
    rows = docs.collect()
    judged = [(r, model.judge(r["text"], coders)) for r in rows]
    stay = [r for r, (lang, _, lead) in judged if lang != "und" and lead >= 0.0005]
    group, _ = components_of([(r["doc_id"], r["text"]) for r in stay], 5, 80)
    single = [r for r in stay if group[r["doc_id"]] == r["doc_id"]]
    plan = mixing.plan_mix(spark.createDataFrame(single, docs.schema)).select("doc_id", "mix_copies").collect()
    want = Counter()
    texts = {r["doc_id"]: r["text"] for r in single}
    for r in plan:
        ids = packing.token_ids(texts[r["doc_id"]], packing.vocabulary_path())
        for k, (start, length) in enumerate(packing.cut(len(ids), 2048)):
            want[r["doc_id"], k, start, length] += r["mix_copies"]
    got = Counter((r["doc_id"], r["piece"], r["start"], r["length"]) for r in corpus_pipeline.run(spark, sf_dir).collect())
    assert got == +want


def test_stages_keep_the_columns(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").filter(F.col("doc_id") < 60)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf_dir).count() == 0
