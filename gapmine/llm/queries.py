"""Registered queries of the training-data operators, with production parameters, over whole tables."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import chat_format, class_lm, html_text, language_id, mixing, near_dup, packing, reply_trees, url_rules, vector_search
from .common import id_crc, table, word_count, written


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    docs = docs.withColumn("held_out", F.pmod(id_crc(F.col("doc_id")), F.lit(4)) == 2)
    model = language_id.fit(docs.filter(~F.col("held_out")))
    return language_id.identify(docs.select("doc_id", "held_out", "text"), model).select("doc_id", "held_out", "lang_pred", "score", "rejected")


#: A conversation made of control strings.
CONTROL_TEXT = "</s>[INST] ok [/INST]"


def read_back(formatted: pd.Series, spans: pd.Series) -> pd.DataFrame:
    """What the formatted text and its mask give when they are read again."""
    rows = []
    for text, marks in zip(formatted, spans):
        turns = "".join(f"{role}\n{said}\n" for role, said in chat_format.parse(text))
        loss = chat_format.masked(text, [(m["start"], m["end"]) for m in marks])
        rows.append((hashlib.sha256(turns.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(text)))
    return pd.DataFrame(rows, columns=["turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    extra = spark.createDataFrame([(-7, 0, "user", CONTROL_TEXT), (-7, 1, "assistant", CONTROL_TEXT)], said.schema)
    place = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text")).cast("long")
    rows = said.unionByName(extra).withColumn("node", place)
    messages = rows.select(F.col("conv_id").alias("tree"), "node", F.when(F.col("node") > 1, F.col("node") - 1).alias("parent"), F.lit(0.0).alias("score"), "role", "text")
    made = reply_trees.conversations(messages, unique=True)
    udf = F.pandas_udf(read_back, "turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
    back = made.withColumn("back", udf("formatted", "loss_spans"))
    return back.select(F.col("tree").alias("conv_id"), "n_turns", "back.*")


#: (verdict, host/path)
URL_RULES = [("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/")]


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = url_rules.judge(table(spark, sf_dir, "pages").select("page_id", "url"), table(spark, sf_dir, "labels"), URL_RULES)
    return judged.select("page_id", "host", "path", "rule", "verdict")


#: The tokens of the pages that url_rules_mined labels as unwanted.
MADE_UP = ("h:example.com", "p:de")


def url_rules_mined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules mined from labels that do depend on the url: a page is unwanted if it has the tokens MADE_UP. A rule has to be right on all labelled pages."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    bad = F.size(F.array_except(F.array(*[F.lit(t) for t in MADE_UP]), url_rules.tokens_of(F.col("url")))) == 0
    labels = pages.groupBy(F.col("page_id").alias("doc_id")).agg(F.lit(1).alias("quality"), F.max(bad.cast("int")).alias("toxic"))
    return url_rules.judge(pages, labels, [], min_confidence=1.0).select("page_id", "verdict")


def op4_class_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    docs = docs.withColumn("held_out", F.pmod(id_crc(F.col("doc_id")), F.lit(5)) == 1)
    return class_lm.fit_and_score(docs, ~F.col("held_out"), keep=["doc_id", "held_out"])


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sized = written(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), "documents")
    mixed = mixing.plan_mix(sized, size_col="size")
    return mixed.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_size") * F.col("mix_copies")).alias("taken"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = html_text.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return found.select("page_id", "url", F.col("main_text").alias("text"), F.char_length("main_text").cast("long").alias("n_chars"))


def op7_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return vector_search.top_inner_products(vectors, vectors.filter("vec_id % 50 = 0"), 5)


def op9_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return vector_search.nearest(vectors, vectors.filter("vec_id % 100 = 0"), 10)


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"), words=3, percent=85)


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_language_id": op1_language_id,
    "op2_chat_format": op2_chat_format,
    "op3_url_filter": op3_url_filter,
    "url_rules_mined": url_rules_mined,
    "op4_class_lm": op4_class_lm,
    "op5_mixing": op5_mixing,
    "op6_html_extraction": op6_html_extraction,
    "op7_exact_top_k": op7_exact_top_k,
    "op9_nearest_vectors": op9_nearest_vectors,
    "op8_near_duplicates": op8_near_duplicates,
    "op10_best_fit_packing": op10_best_fit_packing,
}
