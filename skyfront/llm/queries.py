"""The registered queries of the training-data operators, on whole tables, and their SQL where it can say the same."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import table
from . import exact_dedup, language_id, packing, pieces_codec, sharding, simhash, token_counts, toxicity, url_filter, vector_dedup


def tokenizer_file(name: str) -> str:
    """Where a public vocabulary file lies on this machine; SKYFRONT_TOKENIZERS names another folder."""
    folder = os.environ.get("SKYFRONT_TOKENIZERS")
    if folder:
        return os.path.join(folder, name)
    from skyfront import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.shuffle_into_shards(table(spark, sf_dir, "documents").select("doc_id", "text"), 16)
    crc = F.crc32(F.coalesce("text", F.lit("")).cast("binary"))
    return out.select("doc_id", "size", crc.alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op2_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_duplicates(table(spark, sf_dir, "documents")).drop("__rid")


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents")).drop("__rid")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    network = language_id.fit(docs)
    out = language_id.identify(docs.select("doc_id", "text"), network)
    return out.select("doc_id", language_id.held_out().alias("held_out"), "lang_pred", "score")


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = url_filter.judge(table(spark, sf_dir, "pages").select("page_id", "url"))
    return out.select("page_id", "host", "path", "rule", "verdict", "logit_millionths")


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = packing.pack_documents(table(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json"))
    return out.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "padded_to", "lp_gap")


def op7_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces_codec.encode(table(spark, sf_dir, "documents"), tokenizer_file("piece_bpe_32k.model"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return token_counts.count_tokens(docs, tokenizer_file("byte_bpe_50k.json")).select("doc_id", "n_bytes", "n_tokens", "over_limit")


def op9_vector_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_dedup.near_duplicate_vectors(table(spark, sf_dir, "embeddings"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    chain = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.rate(docs, chain).drop("text")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_sharding, op2_exact_dedup, op3_simhash, op4_language_id, op5_url_filter, op6_packing, op7_sentencepiece, op8_token_counts, op9_vector_dedup, op10_toxicity, pipeline)}


EXACT_SQL = r"""
WITH d AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)"""

#: Cosine in double precision; components by recursion over links of distinct vectors.
VECTOR_SQL = """
WITH RECURSIVE e AS MATERIALIZED (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
    WHERE embedding IS NOT NULL AND list_bool_and(list_transform(embedding, lambda x: x IS NOT NULL AND isfinite(x))) AND list_bool_or(list_transform(embedding, lambda x: x <> 0))),
links AS MATERIALIZED (SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v) AND list_cosine_similarity(a.v, b.v) >= 0.95),
reach(a, b) AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a)
SELECT d.vec_id, coalesce(l.n, 0) AS n_links, least(d.vec_id, coalesce(r.m, d.vec_id)) AS component_id, d.vec_id = least(d.vec_id, coalesce(r.m, d.vec_id)) AS kept
FROM embeddings d LEFT JOIN (SELECT a, count(*) AS n FROM links GROUP BY a) l ON l.a = d.vec_id LEFT JOIN (SELECT a, min(b) AS m FROM reach GROUP BY a) r ON r.a = d.vec_id"""


def oracle_sql() -> dict[str, str]:
    return {"op2_exact_dedup": EXACT_SQL, "op5_url_filter": url_filter.judge_sql(), "op9_vector_dedup": VECTOR_SQL}
