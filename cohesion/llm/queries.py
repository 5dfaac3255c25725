"""Contract queries: each applies one operator to its whole table with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from cohesion.llm import byte_bpe, decontam, exact_dedup, html_text, language_id, minhash, span_dedup, token_counts, token_files, toxicity
from cohesion.llm.paths import BYTE_PATTERN, byte_ranks, word_vocabulary
from cohesion.session import fresh_path


def _table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def op1_html_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract_pages(_table(spark, sf_dir, "pages", "page_id", "url", "html"))


def op2_repeated_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return span_dedup.remove_repeated(_table(spark, sf_dir, "documents", "doc_id", "text"))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.predict_languages(_table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(_table(spark, sf_dir, "documents", "doc_id", "text"))


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "token-files")
    token_files.write_token_files(_table(spark, sf_dir, "documents", "doc_id", "text"), path, word_vocabulary())
    return token_files.read_token_files(spark, path)


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.contamination(_table(spark, sf_dir, "documents", "doc_id", "text"), _table(spark, sf_dir, "benchmark", "item_id", "text"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(_table(spark, sf_dir, "documents", "doc_id", "text"), word_vocabulary())


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(_table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.round_trip(_table(spark, sf_dir, "documents", "doc_id", "text"), byte_ranks(), BYTE_PATTERN)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.predict_toxicity(_table(spark, sf_dir, "documents", "doc_id", "text"), _table(spark, sf_dir, "labels", "doc_id", "toxic"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = (op1_html_main_text, op2_repeated_spans, op3_language_id, op4_exact_dedup, op5_token_files, op6_decontamination, op7_token_counts, op8_near_duplicates, op9_byte_bpe, op10_toxicity)
    return {f.__name__: f for f in found}
