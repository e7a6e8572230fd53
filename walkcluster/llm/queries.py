"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkcluster.llm import bpe_words, chat, embedding_dedup, exact_dedup, line_dedup, near_dedup, packing, token_files, toxicity, warc
from walkcluster.llm._base import table


def op1_warc_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_round_trip(table(spark, sf_dir, "pages"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def op5_site_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.site_lines(table(spark, sf_dir, "pages"))


def op8_vector_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.vector_groups(table(spark, sf_dir, "embeddings"))


def op9_chat_collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.collapsed(table(spark, sf_dir, "conversations"))


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.token_file_digest(table(spark, sf_dir, "documents"), "byte_bpe_50k.json", end_id=2)


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), "word_bpe_49k.json", end_id=0, cap=packing.Capacity.implied(2048))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"))


def op7_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_groups(table(spark, sf_dir, "documents"))


def op10_bpe_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_words.encoding_digest(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_warc_chunks": op1_warc_chunks,
    "op2_toxicity": op2_toxicity,
    "op5_site_lines": op5_site_lines,
    "op8_vector_cells": op8_vector_cells,
    "op9_chat_collapse": op9_chat_collapse,
    "op3_token_files": op3_token_files,
    "op4_best_fit_packing": op4_best_fit_packing,
    "op6_exact_dedup": op6_exact_dedup,
    "op7_minhash": op7_minhash,
    "op10_bpe_words": op10_bpe_words,
}

SQL: dict[str, str] = {
    "op1_warc_chunks": """
        WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
        s AS (SELECT page_id, octet_length(b) AS n, sha1(b) AS d, b,
                     CASE WHEN octet_length(b) >= 1000 THEN max(page_id) OVER (PARTITION BY b) ELSE page_id END AS top FROM p)
        SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
               CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN page_id <> top THEN top END AS refers_to FROM s
    """,
    "op8_vector_cells": """
        WITH RECURSIVE e AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings),
        u AS (SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.9),
        r(id, label) AS (SELECT vec_id, vec_id FROM e UNION SELECT u.b, r.label FROM r JOIN u ON u.a = r.id)
        SELECT e.vec_id, (SELECT count(*) FROM u WHERE u.a = e.vec_id) AS n_links, (SELECT min(label) FROM r WHERE r.id = e.vec_id) AS component_id,
               e.vec_id = (SELECT min(label) FROM r WHERE r.id = e.vec_id) AS kept
        FROM e
    """,
    "op5_site_lines": line_dedup.SQL,
    "op9_chat_collapse": chat.SQL,
    "op6_exact_dedup": """
        SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
               doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
        FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
    """,
}
