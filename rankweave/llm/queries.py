"""The queries of this folder, by name, and their SQL. Each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from rankweave import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import embedding_neardup, license_scan
from .bin_packing import pack
from .byte_bpe import digests
from .common import table
from .pii_surrogates import counts, replace_entities
from .quality_classifier import CUT, held_out, score_quality, train
from .quality_rules import apply_rules, train_field
from .secret_scan import BASE, listed, scan
from .simhash_neardup import near_duplicates
from .warc_archive import round_trip

#: Whoever knows the key can tell which surrogate an entity gets: a real run sets its own under this name of the session's settings. Without it comes a test key.
PII_KEY, TEST_KEY = "spark.rankweave.surrogateKey", "surrogate-key"


def op1_simhash_anchor_cover(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    counts = [F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}") for k, *_ in BASE]
    return found.select("doc_id", *counts, F.sha2(listed(F.col("base")), 256).alias("base_sha256"), listed(F.col("found")).alias("spans"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    return apply_rules(documents, train_field(documents, table(spark, sf_dir, "labels")))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(table(spark, sf_dir, "documents"))


def op8_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    scored = score_quality(documents, train(documents, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))


def op4_warc_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op9_embedding_passes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = embedding_neardup.near_duplicates(table(spark, sf_dir, "embeddings"))
    return found.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op10_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = replace_entities(table(spark, sf_dir, "documents"), spark.conf.get(PII_KEY, TEST_KEY))
    return done.select("doc_id", *counts(F.col("_entities")), F.size("_entities").cast("long").alias("n_entities"), "text")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_simhash_anchor_cover": op1_simhash_anchor_cover,
    "op2_secret_scan": op2_secret_scan,
    "op3_quality_rules": op3_quality_rules,
    "op4_warc_index": op4_warc_index,
    "op5_byte_bpe": op5_byte_bpe,
    "op6_best_fit_packing": op6_best_fit_packing,
    "op7_license_scan": op7_license_scan,
    "op8_quality_classifier": op8_quality_classifier,
    "op9_embedding_passes": op9_embedding_passes,
    "op10_pii_surrogates": op10_pii_surrogates,
}
SQL: dict[str, str] = {
    "op4_warc_index": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
        q AS (SELECT page_id, CAST(octet_length(encode(h)) AS BIGINT) AS payload_bytes, sha1(h) AS payload_digest,
                     max(page_id) OVER (PARTITION BY h) AS keeper FROM p)
        SELECT page_id, payload_bytes, payload_digest,
               CASE WHEN payload_bytes < 1000 OR page_id = keeper THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN payload_bytes < 1000 OR page_id = keeper THEN NULL ELSE keeper END AS refers_to
        FROM q""",
}
