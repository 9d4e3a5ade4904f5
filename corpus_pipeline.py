"""A training-data pipeline over the documents table: language ID, line dedup, near-duplicates, secrets, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's
docs.  All but the last return the columns of documents.  The stages' tables lie in the shared folder and go when the
application ends.

Defined results.  Null or empty texts have no language and go at the first stage; null languages are filled with the
prediction.  Null, repeated and odd ids name no row: every stage works by rows.  Extra columns pass unchanged, whatever their
names.  Empty table: empty result.
"""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from windowcount.llm import best_fit_packing, language_id, line_dedup, secret_scan, simhash_dedup
from windowcount.llm._common import documents, written


_OWN = ("doc_id", "text", "lang", "source", "n_chars")


def _keeping_columns(stage):
    """Extra columns go through a stage under names that no operator uses, and come back as they were."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        names = {c: c if c in _OWN else f"__wc_in_{i}" for i, c in enumerate(docs.columns)}
        out = stage(spark, docs.select([F.col(f"`{c}`").alias(n) for c, n in names.items()]), sf_dir)
        return out.select([F.col(n).alias(c) for c, n in names.items()])

    return run


def _with_length(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else docs


@_keeping_columns
def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without letters or without a clear language go; null languages are filled with the prediction."""
    scored = language_id.predict(docs, language_id.train(docs))
    kept = scored.where((F.col("lang_pred") != "und") & (F.col("score") >= language_id.SURE))
    return kept.withColumn("lang", F.coalesce("lang", "lang_pred"))


@_keeping_columns
def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of repeated runs of lines go; documents of which no line is left go with them."""
    left = line_dedup.dedup_lines(docs)
    return _with_length(left.where((F.col("n_deleted") == 0) | (F.col("n_deleted") < F.col("n_lines"))))


@_keeping_columns
def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each component stays: of the smallest doc_id (null ids last), then of the smallest hash of the text."""
    # null and repeated ids do not name a row, so rows get keys, which hold once they are written
    docs = written(docs.withColumn("__wc_key", F.monotonically_increasing_id()), "keyed")
    rank = F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"), F.col("__wc_key").alias("key"))
    found = simhash_dedup.near_duplicates(docs.select(rank.alias("doc_id"), "text"))
    first = found.where(F.col("doc_id.key") == F.col("component_id.key")).select(F.col("doc_id.key").alias("__wc_key"))
    return docs.join(first, "__wc_key", "left_semi")


@_keeping_columns
def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a mark; every document stays."""
    return _with_length(secret_scan.redact(docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their sequence and offset."""
    return best_fit_packing.pack(docs)


STAGES = [
    ("language ID", identify_language),
    ("line dedup", dedup_lines),
    ("SimHash near-dedup", drop_near_duplicates),
    ("secret scans", redact_secrets),
    ("best-fit packing", pack_sequences),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = written(docs, f"stage{i}")
    return docs
