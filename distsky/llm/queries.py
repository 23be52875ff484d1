"""The queries of this subpackage, each over its whole table, and their SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from distsky.llm import avi_clips, html_main, language_id, mixing, packing, quality, simhash_dedup, substring_dedup, token_counts, warc
from distsky.llm.shared import documents, pages
from distsky.sources.storage import new_path


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return substring_dedup.remove_repeats(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    path = language_id.vocabulary_path()
    model = language_id.train(docs, ~held_out, path)
    found = language_id.predict(docs.select("doc_id", "text"), model, path)
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    captures = pages(spark, sf_dir).select(F.col("page_id").alias("id"), "url", F.coalesce("html", F.lit("")).alias("payload"))
    path = new_path(spark, "archive")
    warc.write_archive(captures, path)
    found = warc.assemble(warc.read_records(spark, path), payloads=False)
    is_revisit = F.col("main.record_type") == "revisit"
    return found.select(
        F.col("capture_key").cast("long").alias("page_id"),
        F.when(is_revisit, F.col("original.payload_bytes")).otherwise(F.col("main.payload_bytes")).alias("payload_bytes"),
        F.when(is_revisit, F.col("original.payload_digest")).otherwise(F.col("main.payload_digest")).alias("payload_digest"),
        F.col("main.record_type").alias("record_type"),
        F.when(is_revisit, F.col("original.capture_key").cast("long")).alias("refers_to"),
        F.col("request.record_id").alias("request_id"),
        F.expr("try_cast(regexp_extract(cast(metadata.payload as string), 'payloadBytes: ([0-9]+)', 1) as bigint)").alias("metadata_bytes"),
    )


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = mixing.mix(documents(spark, sf_dir).select("doc_id", "text", "source"), keep_text=False)
    return found.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def op5_avi_clips(spark: SparkSession, sf_dir: str) -> DataFrame:
    return avi_clips.stored_features(documents(spark, sf_dir).select("doc_id", "text"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(documents(spark, sf_dir).select("doc_id", "text"))


def op7_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_dedup.near_duplicates(documents(spark, sf_dir).select("doc_id", "text"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality.apply_rules(documents(spark, sf_dir).select("doc_id", "text", "lang", "source"), keep_text=False)
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir).select("doc_id", "text", "source"))


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_main.extract(pages(spark, sf_dir).select("page_id", "url", "html"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    q.__name__: q
    for q in (op1_substring_dedup, op2_language_id, op3_warc, op4_mixing, op5_avi_clips, op6_token_counts, op7_simhash_dedup, op8_quality_rules, op9_packing, op10_html_extraction, pipeline)
}

ORACLES: dict[str, str] = {"op1_substring_dedup": substring_dedup.ORACLE, "op4_mixing": mixing.ORACLE, "op8_quality_rules": quality.oracle()}
