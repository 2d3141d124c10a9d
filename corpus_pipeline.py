"""The corpus pipeline: language ID, near-duplicates, repeated passages, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each stage's result as Parquet in the shared
folder and reads it again as the next stage's documents; a stage's table goes once the next one is written. All stages but
the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basketflow.llm import best_fit, language_id, mixing, ngram_join, substring_dedup
from basketflow.llm.common import DOC_COLUMNS, documents
from basketflow.session import Tables, cut, ship


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has a language go on, with that language; texts without a letter are rejected."""
    d = documents(docs)
    known = language_id.identify(d, language_id.train(d)).where("lang_pred <> 'und'")
    return known.select(*[F.col("lang_pred").alias("lang") if c == "lang" else F.col(c) for c in DOC_COLUMNS])


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays, that with the smallest id."""
    return ngram_join.one_of_each(docs)


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words under windows that start in a document with a smaller id go; documents of which nothing stays go."""
    return substring_dedup.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents taken so that domains, languages and sources meet their weights; one row for each epoch."""
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents placed in sequences of 1024 tokens."""
    return best_fit.pack(cut(best_fit.tokenized(docs)))


STAGES = [
    ("language_id", identify_language),
    ("ngram_join", drop_near_duplicates),
    ("substring_dedup", drop_repeated_passages),
    ("mixing", mix_sources),
    ("best_fit", pack_sequences),
]

#: Language ID and packing are not expressible in SQL; tests hold ``run`` against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    ship(spark)
    tables, before = Tables(spark, "pipeline"), None
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (name, stage) in enumerate(STAGES):
        docs = tables.put(stage(spark, docs, sf_dir), f"{number}-{name}")
        if before is not None:
            tables.drop(before)
        before = f"{number}-{name}"
    return docs
