"""One query for each operator of this subpackage, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chunks, decontaminate, mixing, quality, secret_scan, simhash, tiff, tokens, toxicity, url_filter
from .common import crc_mod, table

VOCABULARY = 49408


def tokenizer_path() -> str:
    from rulecast import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id, host, path, rule and verdict of every page; confidence is that of the mined combination, if one holds."""
    return url_filter.judged(table(spark, sf_dir, "pages"), table(spark, sf_dir, "labels"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, item_id, start, end, edits of every benchmark item found in a document."""
    return decontaminate.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).withColumnRenamed("id", "doc_id")


def op3_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, read back from the encoded files."""
    files = tokens.encode(table(spark, sf_dir, "documents").select("doc_id", "text"), tokenizer_path(), VOCABULARY)
    return tokens.decode(files).withColumnRenamed("id", "doc_id")


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, size, source_size, target and the words taken of every document."""
    mix = mixing.copies(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return mix.select("doc_id", F.col("_size").alias("size"), F.col("_source_size").alias("source_size"), F.col("_target").alias("target"), (F.col("_size") * F.col("_copies")).alias("taken"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score and predicted of every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = quality.scored(docs, quality.train(docs, table(spark, sf_dir, "labels")))
    return found.select(F.col("id").alias("doc_id"), F.coalesce(crc_mod("id", 3) == 1, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, fingerprint and component_id of every document."""
    found = simhash.groups(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(F.col("id").alias("doc_id"), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op7_tiff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes, digests and features of every document's text, stored as TIFF and read back."""
    return tiff.payloads(tiff.stored(table(spark, sf_dir, "documents"), forms=tiff.MIXED)).withColumnRenamed("id", "doc_id")


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256 and spans of every document."""
    return secret_scan.digests(secret_scan.scan(table(spark, sf_dir, "documents"))).withColumnRenamed("id", "doc_id")


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, start, end, words, run_words, first_doc_id and kept of every passage that several documents hold."""
    return chunks.repeats(table(spark, sf_dir, "documents")).withColumnsRenamed({"id": "doc_id", "first_id": "first_doc_id"})


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted and the number of toxic passages of every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = toxicity.scored(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))
    return found.select(F.col("id").alias("doc_id"), F.coalesce(crc_mod("id", 4) == 2, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.3, 1).otherwise(0).alias("predicted"), F.size("segments").alias("passages"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_url_filter": op1_url_filter,
        "op2_decontaminate": op2_decontaminate,
        "op3_token_ids": op3_token_ids,
        "op4_mixing": op4_mixing,
        "op5_quality": op5_quality,
        "op6_simhash": op6_simhash,
        "op7_tiff": op7_tiff,
        "op8_secrets": op8_secrets,
        "op9_substrings": op9_substrings,
        "op10_toxicity": op10_toxicity,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_url_filter": url_filter.SQL, "op4_mixing": mixing.SQL}
