"""The registered queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, debruijn, html, langid, media, mixing, pieces, quality, simhash, substrings
from .common import read


def op1_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    stored = media.encode_column(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return media.decode_features(stored).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    return quality.quality_filter(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    profiles = langid.learn_profiles(docs, "text", "lang", "doc_id", ~langid.held_out(F.col("doc_id")))
    rows = docs.select("doc_id", langid.held_out(F.col("doc_id")).alias("held_out"), "text")
    return langid.identify(rows, profiles).select("doc_id", "held_out", "lang_pred", "score")


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract_main_text(read(spark, sf_dir, "pages").select("page_id", "url", "html"))


def op5_simhash_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(read(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", simhash.hex_fp(F.col("fp")).alias("fingerprint"), "component_id")


def op6_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return substrings.remove_repeated_bytes(docs, keep_bytes=False).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def op7_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate_perspectives(read(spark, sf_dir, "conversations"))


def op8_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents, _ = mixing.plan_mix(read(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return documents.select("doc_id", "size", "source_size", "target", "taken")


def op9_piece_segmentation(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    found = pieces.encode_column(docs, keep=("pieces", "n_best_changes"), keep_text=False)
    return found.select("doc_id", "n_pieces", "pieces", "score", "n_best_scores", "n_best_changes", "ids_sha256", "n_best_sha256", "round_trip")


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return debruijn.remove_repeated_windows(docs, keep_text=False).select("doc_id", "n_words", "n_removed", "kept_sha256")


def queries() -> dict:
    found = [
        op1_media_columns, op2_quality_rules, op3_language_id, op4_html_extraction, op5_simhash_neardup,
        op6_suffix_array_dedup, op7_chat_formatting, op8_source_mixing, op9_piece_segmentation, op10_substring_dedup,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    from . import oracles

    return oracles.SQL
