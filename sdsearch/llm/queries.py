"""The ten operators as queries over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import ann_forest, bpe, exact_dedup, lang_id, packing, pii, secret_scan, simhash, token_counts, toxicity
from .common import table


def vocabulary(name: str) -> str:
    """Where the public vocabulary file of this name is installed."""
    from sdsearch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.digest(table(spark, sf_dir, "documents"))


def op3_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann_forest.nearest(table(spark, sf_dir, "embeddings"), "vec_id % 20 = 0")


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.predict(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.digest(table(spark, sf_dir, "documents"))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.duplicates(table(spark, sf_dir, "documents"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lang_id.predict(table(spark, sf_dir, "documents"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def packing_three_limits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The packing under capacities of which each binds."""
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"), packing.THREE)


QUERIES = {f.__name__: f for f in (op1_bpe, op2_pii, op3_nearest, op4_toxicity, op5_secrets, op6_exact_dedup, op7_language, op8_token_counts, op9_simhash, op10_packing, packing_three_limits)}

ORACLE_SQL = {
    "op6_exact_dedup": r"""
        WITH bare AS (
            SELECT doc_id, length(coalesce(text, '')) AS points,
                   regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS body
            FROM documents),
        ranked AS (
            SELECT doc_id, sha256(body) AS text_sha256,
                   first_value(doc_id) OVER (PARTITION BY body ORDER BY points DESC, doc_id NULLS LAST) AS keep_id,
                   count(*) OVER (PARTITION BY body) AS group_size
            FROM bare)
        SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, text_sha256
        FROM ranked""",
}
