"""Registered queries of the training-data operators and their oracles."""

from __future__ import annotations

from snapdelta import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from snapdelta.llm import byte_bpe, chat_format, html_extract, media_tiff, minhash_forest, oracles, packing, quality, substring_dedup, url_filter, vector_search
from snapdelta.session import read_table

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
WORD_VOCABULARY = _tokenizer_assets.path("word_bpe_49k.json")


def op1_minhash_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash_forest.near_duplicates(read_table(spark, sf_dir, "documents"), 3, (85, 100))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read_table(spark, sf_dir, "documents"), WORD_VOCABULARY)


def op3_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_search.top10_embeddings(read_table(spark, sf_dir, "embeddings"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.substring_digests(read_table(spark, sf_dir, "documents"))


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_format.format_digests(read_table(spark, sf_dir, "conversations"))


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality.classify(docs, read_table(spark, sf_dir, "labels"), keep_text=False)


def op7_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract_pages(read_table(spark, sf_dir, "pages"))


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.bpe_digests(read_table(spark, sf_dir, "documents"), RANKS)


def op9_media_tiff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_tiff.media_digests(read_table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge_pages(read_table(spark, sf_dir, "pages"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_minhash_forest, op2_best_fit_packing, op3_exact_top_k, op4_substring_dedup, op5_chat_format,
        op6_quality_classifier, op7_html_extract, op8_byte_bpe, op9_media_tiff, op10_url_filter,
    )
}

ORACLES = {
    "op1_minhash_forest": oracles.NEAR_DUPLICATES,
    "op4_substring_dedup": oracles.SUBSTRING_DEDUP,
    "op5_chat_format": oracles.CHAT_FORMAT,
    "op3_exact_top_k": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS v
            FROM embeddings
            WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), pairs AS (
            SELECT q.vec_id AS query_id, c.vec_id,
                   CAST(list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) AS BIGINT) AS score
            FROM v q JOIN v c ON q.vec_id <> c.vec_id
            WHERE q.vec_id % 100 = 0
        )
        SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (
            SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM pairs
        ) WHERE rank <= 10
    """,
}
