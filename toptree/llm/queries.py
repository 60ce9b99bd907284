"""The registered queries of the training-data operators, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.llm import chat, licences, mixing, ngram_join, ordinal, packing, quality_rules, topk, toxicity, url_filter

#: Score from which a document counts as toxic.
TOXIC_FROM = 0.3
#: Least probability of the upper grade for a document to be kept.
GOOD_FROM = 0.5


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _learning_rows(labels: DataFrame) -> DataFrame:
    return labels.where(~toxicity.held_out(F.col("doc_id")))


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, _learning_rows(labels))
    rows = toxicity.score(docs, model)
    return rows.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= TOXIC_FROM).cast("int").alias("predicted"))


def op2_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, 5)


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotations(_table(spark, sf_dir, "conversations"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op5_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.plan(_table(spark, sf_dir, "documents"))


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's expected grade and tail probability, learned outside the held-out fold."""
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    rows = ordinal.score(docs, ordinal.fit(docs, _learning_rows(labels)))
    return rows.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "expected_grade", "tail_1", (F.col("tail_1") >= GOOD_FROM).alias("kept"))


def op7_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(_table(spark, sf_dir, "documents"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = quality_rules.judge(_table(spark, sf_dir, "documents"))
    first = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return rows.select(*first, *(x for x in rows.columns if x not in first))


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.join(_table(spark, sf_dir, "documents"), ngram_join.Threshold(4, 85, 100))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(_table(spark, sf_dir, "pages"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (
        op1_toxicity, op2_top_k, op3_chat, op4_packing, op5_mixing, op6_quality, op7_licences, op8_quality_rules, op9_ngram_join, op10_url_filter
    )
}

ORACLE_SQL: dict[str, str] = {
    "op2_top_k": topk.TOP_K_SQL,
    "op3_chat": chat.ROTATIONS_SQL,
    "op5_mixing": mixing.PLAN_SQL,
    "op8_quality_rules": quality_rules.JUDGE_SQL,
    "op9_ngram_join": ngram_join.join_sql(4, 85, 100),
    "op10_url_filter": url_filter.JUDGE_SQL,
}
