"""The corpus pipeline: quality rules, near-dedup, suffix-array dedup, secret redaction, packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns
of documents (n_chars follows the text where a stage changes it). Nulls, empty texts, repeated rows and further
columns are as the operators' docstrings say; a document that loses all its text stays, as an empty one."""

from __future__ import annotations

from tilelocate import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilelocate.llm import neardup, packing, quality, secrets, suffixes
from tilelocate.llm.common import discard, scratch, table, write

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _columns(df: DataFrame) -> DataFrame:
    return df.select(*COLUMNS)


def _keyed(docs: DataFrame, *columns: str) -> DataFrame:
    """docs with _row, a hash of columns: rows that agree in them are decided on alike; ids may be null or repeat."""
    return _columns(docs).withColumn("_row", F.xxhash64(*columns))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality rules keep; a verdict depends on text and lang alone."""
    rows = _keyed(docs, "doc_id", "text", "lang").withColumn("_n", F.length(F.coalesce("text", F.lit(""))).cast("long"))
    verdict = quality.judge(rows.select(F.col("_row").alias("doc_id"), "text", "lang"))
    rejected = verdict.where("not kept").select(F.col("doc_id").alias("_row"), F.col("n_chars").alias("_n")).distinct()
    return _columns(rows.join(rejected, ["_row", "_n"], "left_anti"))


def minhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies: the one with the smallest id (null comes last), of those the smallest lang
    and source. Rows without a word are no copies of each other: all stay."""
    some = F.coalesce(F.col("text").rlike("[^\\x20\\x09-\\x0D]"), F.lit(False))
    rows = _keyed(docs.where(some), "doc_id", "text")
    groups = neardup.classify(rows.select(F.col("_row").alias("doc_id"), "text")).select(F.col("doc_id").alias("_row"), "component_id")
    ids = rows.select("_row", F.col("doc_id").alias("id")).distinct()
    first = ids.join(groups.distinct(), "_row").groupBy("component_id").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "_row")).alias("m"))
    left = rows.join(first.select("m._row"), "_row", "left_semi")
    once = F.row_number().over(Window.partitionBy("_row").orderBy("lang", "source"))
    left = left.withColumn("_k", once).where("_k = 1")
    return _columns(left).unionByName(_columns(docs.where(~some)))


def suffix_array_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the byte strings that occur earlier; a null text stays null."""
    return _columns(suffixes.cut(_columns(docs)).withColumn("n_chars", F.length("text").cast("long")))


def secret_scans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with secrets replaced by a mark."""
    out = secrets.redact(_columns(docs))
    return _columns(out.withColumn("n_chars", F.length("text").cast("long")))


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 2048 tokens in their sequences."""
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), 2048)


STAGES = [
    ("quality_rules", quality_rules),
    ("minhash_near_dedup", minhash_near_dedup),
    ("suffix_array_dedup", suffix_array_dedup),
    ("secret_scans", secret_scans),
    ("best_fit_packing", best_fit_packing),
]

#: The forest and the tokenizer are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents; what a stage wrote for itself goes when its result is written."""
    docs = _columns(table(spark, sf_dir, "documents"))
    before = None
    for name, stage in STAGES[:-1]:
        with scratch(spark):
            docs, path = write(stage(spark, docs, sf_dir), name)
        if before is not None:
            discard(spark, before)
        before = path
    return STAGES[-1][1](spark, docs, sf_dir)
