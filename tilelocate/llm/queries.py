"""The queries of this subpackage: each applies its operator to the whole intended table with production parameters."""

from __future__ import annotations

from tilelocate import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, fingerprints, language, lm, neardup, oracles, packing, quality, secrets, suffixes, urls
from .common import table


def op1_document_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edited_and_next(table(spark, sf_dir, "documents"))


def op2_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.as_findings(secrets.scan(table(spark, sf_dir, "documents")))


def op3_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.dedup(table(spark, sf_dir, "documents")).drop("spans")


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = lm.score(table(spark, sf_dir, "documents"))
    return scored.select("doc_id", "n_tokens", F.round("log_score", 6).alias("log_score"), F.round("mean_log_score", 6).alias("mean_log_score"))


def op5_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.classify(table(spark, sf_dir, "documents"))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    docs = docs.withColumn("held_out", language.held_out(F.col("doc_id")))
    model = language.fit(docs.where("not held_out"), F.col("text"), F.col("lang"))
    return language.predict(docs.select("doc_id", "text", "held_out"), model)


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents")).drop("n_chars", "lang")


def op8_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.roundtrip(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), 2048)


QUERIES = {f.__name__: f for f in (op1_document_fingerprints, op2_secret_scans, op3_suffix_array_dedup, op4_lm_scoring, op5_minhash_near_dedup, op6_language_id, op7_quality_rules, op8_url_filters, op9_byte_bpe, op10_best_fit_packing)}

#: Fingerprints, forests, models trained here and the tokenizers are beyond SQL; tests hold those against brute force.
ORACLES = {
    "op3_suffix_array_dedup": oracles.OP3,
    "op4_lm_scoring": oracles.OP4,
    "op5_minhash_near_dedup": oracles.OP5,
    "op7_quality_rules": oracles.OP7,
    "op8_url_filters": oracles.OP8,
}
