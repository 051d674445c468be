"""From raw documents to packed training sequences: language, exact copies, near copies, personal data, packing.

Each stage takes what its predecessor kept and returns the columns of `documents`; the last returns the packing.
Ids need not be unique or present: exact and near dedup choose rows by id and text, so one row of each group stays.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sdsearch.llm import exact_dedup, lang_id, packing, pii, simhash
from sdsearch.llm.common import Store, keep_rows
from sdsearch.llm.queries import vocabulary


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without a letter, and those whose best two languages are nearly as good, go."""
    return lang_id.keep_identified(docs)


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts one row stays: the longest, then that of the smallest id; rows of one or no id with other texts stay."""
    return keep_rows(docs, exact_dedup.keepers(docs))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of linked texts one row stays, that of the smallest id."""
    return keep_rows(docs, simhash.keepers(docs))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data become <kind>; n_chars follows the text."""
    clean = pii.redact(docs)
    return clean.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else clean


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("language", language), ("exact_copies", exact_copies), ("near_copies", near_copies), ("personal_data", personal_data), ("packed", packed)]

#: SQL can't express the stages' learning, fingerprints and packing; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    store = Store(spark, "pipeline")
    for name, stage in STAGES[:-1]:
        docs = store.put(name, stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
