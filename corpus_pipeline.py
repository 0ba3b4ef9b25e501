"""A corpus pipeline of five stages over ``documents``, each written as Parquet before the next reads it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from skyfront.llm import exact_dedup, language_id, near_copies, packing, toxicity
from skyfront.llm.queries import tokenizer_file
from skyfront.runtime import forget, table, use_shared_folder


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language can be told; null, empty and letterless texts go."""
    return language_id.keep_identified(docs)


def not_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def one_of_each_text(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_exact_duplicates(docs)


def one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts that op3's fingerprints link and texts with similar sets of shingles, linked together: one row of each component."""
    return near_copies.drop_near_copies(docs, fingerprints=True)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, tokenizer_file("word_bpe_49k.json"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", known_language),
    ("toxicity", not_toxic),
    ("exact_dedup", one_of_each_text),
    ("near_dedup", one_of_near_copies),
    ("packing", packed),
]

#: Learned stages cannot be said in SQL; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written to the shared folder and read again; the last one's result.

    What a stage has read is deleted once its own result is written; the last stage's input stays, being read when
    the result is.
    """
    use_shared_folder(spark)
    folder = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/corpus-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs.write.mode("overwrite").parquet(f"{folder}/{i}_{name}")
            docs = spark.read.parquet(f"{folder}/{i}_{name}")
            if i:
                forget(spark, f"{folder}/{i - 1}_{STAGES[i - 1][0]}")
    return docs
