"""Corpus pipeline: language, near-duplicates, benchmark leaks, personal data, token ids; each stage on what the last kept."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellpyramid.llm import decontaminate, langid, pii, pieces, simhash
from cellpyramid.llm.common import remove, shared_folder, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has letters and a language that the network is not lost about."""
    return langid.keep_known(docs)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each component of fingerprints."""
    return simhash.keep_first(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, its spans of personal data replaced by their kinds; n_chars follows the text."""
    found = pii.redact(docs)
    return found.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document that is left."""
    return pieces.encode(docs)


#: Stages in order; each but the last returns the columns of documents.
STAGES = [
    ("language", language),
    ("near_duplicates", deduplicate),
    ("decontamination", decontamination),
    ("personal_data", personal_data),
    ("sentencepiece", token_ids),
]

#: SQL cannot express the network, the fingerprints' hashes or the segmentation: tests compare with brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each stage's rows written as Parquet to the session's shared folder and read again.

    A stage's folder is removed when the next one's is written; the last, which the result reads, stays.
    """
    docs, folder, before = table(spark, sf_dir, "documents", *COLUMNS), f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}", []
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        remove(spark, *before)
        before = [f"{folder}/{name}"]
    return STAGES[-1][1](spark, docs, sf_dir)
