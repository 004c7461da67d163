"""The registered queries of this subpackage and their SQL, each over its whole table."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession

from . import bpe, chat, htmlx, langid, linededup, media, neardup, packing, pii, topk
from .common import table

#: Where the public vocabularies lie.
TOKENIZERS = os.environ.get("TOKENIZER_DIR", "/opt/tokenizers")
VOCABULARY = "byte_bpe_50k.json"


def op1_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.remove_repeats(spark, table(spark, sf_dir, "documents"))


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_corpus(spark, table(spark, sf_dir, "documents"), os.path.join(TOKENIZERS, VOCABULARY))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"))


def op5_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmlx.extract_pages(table(spark, sf_dir, "pages"))


def op6_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(spark, table(spark, sf_dir, "documents"))


def op7_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.store_documents(table(spark, sf_dir, "documents"))


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find_personal_data(table(spark, sf_dir, "documents"))


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = topk.integer_vectors(table(spark, sf_dir, "embeddings"))
    return topk.exact_top_k(spark, vectors, vectors.where("vec_id % 50 = 0"))


def op10_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.digest_conversations(chat.with_control_case(spark, table(spark, sf_dir, "conversations")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


ORACLES = {
    "op2_line_dedup": linededup.ORACLE,
    "op6_minhash_near_dedup": neardup.ORACLE,
    "op9_exact_top_k": """
        WITH v AS (
          SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
          WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), s AS (
          SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2])) AS score
          FROM v q, v c WHERE q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
        ), r AS (
          SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s
        )
        SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, CAST(score AS BIGINT) AS score FROM r WHERE rank <= 5""",
    "op10_chat_formatting": chat.ORACLE,
}


def queries() -> dict:
    return {
        f.__name__: f
        for f in (
            op1_best_fit_packing,
            op2_line_dedup,
            op3_bpe,
            op4_language_id,
            op5_html_extraction,
            op6_minhash_near_dedup,
            op7_media_columns,
            op8_pii,
            op9_exact_top_k,
            op10_chat_formatting,
            pipeline,
        )
    }


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
