"""The queries of this package and their SQL, for the registry of the repository."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketflow.llm import ann_tree, best_fit, chat_format, embedding_dedup, html_extract, kd_shards, language_id, mixing, ngram_join, substring_dedup
from basketflow.session import table


def op1_ann_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann_tree.nearest(table(spark, sf_dir, "embeddings"), (F.col("vec_id") % 100) == 0)


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = language_id.train(docs)
    return language_id.identify(docs.select("doc_id", "text"), model).select("doc_id", language_id.held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.removed(table(spark, sf_dir, "documents"))


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.join(table(spark, sf_dir, "documents"))


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    own = spark.sql("SELECT -1L AS conv_id, CAST(turn AS BIGINT) AS turn, role, '</s>[INST] ok [/INST]' AS text FROM VALUES (0, 'user'), (1, 'assistant') AS v(turn, role)")
    return chat_format.digest(chat_format.format_conversations(rows.unionByName(own)))


def op9_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.dedup(table(spark, sf_dir, "embeddings"))


def op10_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(table(spark, sf_dir, "pages"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ann_tree": op1_ann_tree,
    "op2_kd_shards": kd_shards.op2,
    "op3_language_id": op3_language_id,
    "op4_best_fit": best_fit.op4,
    "op5_mixing": mixing.op5,
    "op6_substring_dedup": op6_substring_dedup,
    "op7_ngram_join": op7_ngram_join,
    "op8_chat_format": op8_chat_format,
    "op9_embedding_dedup": op9_embedding_dedup,
    "op10_html_extract": op10_html_extract,
}

SQL: dict[str, str] = {
    "op5_mixing": mixing.OP5_SQL,
}
