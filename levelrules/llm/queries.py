"""Driver queries of the corpus operators: each a thin layer over its operator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import language_id, media, mixing, packing, pii, quality, simhash, token_file, vectors, warc
from .common import load


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.rates(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op4_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.store_and_read(load(spark, sf_dir, "documents"))


def op5_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_duplicates(load(spark, sf_dir, "embeddings"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(load(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.find(load(spark, sf_dir, "documents"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive(load(spark, sf_dir, "pages"))


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(load(spark, sf_dir, "documents"))


def op10_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_file.write_and_read(load(spark, sf_dir, "documents"))


def queries() -> dict:
    return {
        "op1_packing": op1_packing,
        "op2_mixing": op2_mixing,
        "op3_quality": op3_quality,
        "op4_media": op4_media,
        "op5_vectors": op5_vectors,
        "op6_simhash": op6_simhash,
        "op7_pii": op7_pii,
        "op8_warc": op8_warc,
        "op9_language_id": op9_language_id,
        "op10_token_file": op10_token_file,
    }


WARC_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages),
d AS (SELECT page_id, octet_length(payload) AS n, sha256(payload) AS digest FROM p),
f AS (SELECT digest, min(page_id) AS first_id FROM d GROUP BY digest)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d.digest AS payload_digest,
       CASE WHEN n >= 100 AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= 100 AND page_id <> first_id THEN first_id END AS refers_to
FROM d JOIN f ON d.digest = f.digest
"""


def oracle_sql() -> dict[str, str]:
    return {"op8_warc": WARC_SQL}
