"""The corpus pipeline: stages over documents, each written as Parquet and reread as the next one's input.

Language ID rejects documents and corrects `lang`; of each group of near duplicates (five-word shingles, similarity of
0.8 or more) the smallest doc_id stays; documents with benchmark passages go; owner-specific credentials are masked;
the last stage adds token ids, counts and digests to what is left. Verdicts are given row by row, whatever the doc_ids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dagview.llm import bpe, decontam, langid, neardup, secrets
from dagview.llm._common import materialize, table, with_row_key

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row has its own verdict, also where doc_ids are missing or repeated."""
    rows, key = with_row_key(docs)
    told = langid.identify_documents(rows, key).where("kept").select(F.col(key).alias("id"), F.col("lang").alias("told"))
    return rows.join(told, rows[key] == told["id"]).withColumn("lang", F.col("told")).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group stays: the one with the smallest doc_id, rows without one last."""
    rows, key = with_row_key(docs)
    gone = neardup.grouped(rows, key, size=5, percent=80).where("NOT kept").select(key)
    return rows.join(gone, key, "left_anti").select(*docs.columns)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that leak go, and no other row with them."""
    rows, key = with_row_key(docs)
    leaks = decontam.contaminated(rows.select(F.col(key).alias("doc_id"), "text"), table(spark, sf_dir, "benchmark"))
    leaks = materialize(leaks.select(F.col("doc_id").alias(key)).distinct(), "leaks")
    return rows.join(leaks, key, "left_anti").select(*docs.columns)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Masked texts are other texts, so n_chars follows them."""
    return secrets.redact(docs).withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The training rows: the columns of documents, the token ids, and the digests that tell whether these are right."""
    return bpe.encoded(docs)


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("mask_secrets", mask_secrets),
    ("encode", encode),
]
#: SQL can't express the stages; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(*COLUMNS)
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
