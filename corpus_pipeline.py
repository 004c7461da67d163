"""From raw documents to packed training sequences, stage by stage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cubeloom.llm import langid, linededup, neardup, packing, pii
from cubeloom.llm.common import Workspace, table


def _columns(docs: DataFrame) -> DataFrame:
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.col("text"), F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), F.col("n_chars").cast("long").alias("n_chars")
    )


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter (null and empty texts among them), or unlike every language learnt, go; lang becomes the prediction.

    As in all stages, rows without an id or that repeat one are rows like others, columns beyond those of documents
    are ignored, and an empty table gives an empty result.
    """
    docs = _columns(docs)
    prototypes, least = langid.learn_profiles(docs.select("text", "lang"))
    kept = langid.screen(docs.select("doc_id", "text", "source", "n_chars"), prototypes, least, "doc_id long, text string, source string, n_chars long").where("known")
    return kept.select("doc_id", "text", F.col("lang_pred").alias("lang"), "source", "n_chars")


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that stood in an earlier document go; documents of which nothing is left go, those that came null or empty stay."""
    clean = linededup.remove_repeats(spark, _columns(docs), passed=("lang", "source", "n_chars"))
    n_chars = F.when(F.col("n_removed") == 0, F.col("n_chars")).otherwise(F.length("text")).cast("long").alias("n_chars")
    row = F.struct("doc_id", "text", "lang", "source", n_chars)
    # A filter would be pushed below and take the removal with it, once for each mention; exploding is not.
    return clean.select(F.explode(F.when((F.col("n_removed") == 0) | (F.length("text") > 0), F.array(row))).alias("d")).select("d.*")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every group of near-duplicates the document with the smallest id stays; texts without words are in no group."""
    docs = _columns(docs)
    gone = neardup.near_duplicates(spark, docs).where(~F.col("kept")).select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(docs.columns)


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data are replaced by their kinds; null texts stay null."""
    docs = _columns(docs)
    return pii.redact(docs).withColumn("n_chars", F.coalesce(F.length("text").cast("long"), F.lit(0)))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where every document's pieces stand in the bins; null texts are empty."""
    return packing.pack_documents(_columns(docs))


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", drop_repeated_lines),
    ("minhash_near_dedup", drop_near_duplicates),
    ("pii", redact_personal_data),
    ("best_fit_packing", pack_sequences),
]

#: SQL can express neither the first stage nor the last; tests/llm holds them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    work = Workspace(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        made = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return made
        made = work.keep(made)
        if k:
            work.drop(docs)  # the stage before is read no more
        docs = made
    return docs
