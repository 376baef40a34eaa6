"""Corpus pipeline: five stages over documents, each written as Parquet and reread by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from proxygraph.llm import langid, mixing, pieces, resemblance, substrings
from proxygraph.llm.common import Written, packed, read, row_keys

#: Rows with null text or no letters have no language and go.
REJECTED = "und"


def _rest(docs: DataFrame) -> list[str]:
    return [c for c in docs.columns if c != "text"]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents whose text has a language; profiles come from a hash sample of about langid.TRAIN_ROWS labelled rows a language.

    Null, blank and letterless texts go, and so does everything if no row has a language to learn from.  Long texts are read whole,
    repeated rows stay, an empty table stays empty, and extra columns pass through under any name.
    """
    profiles = langid.learn_profiles(docs, "text", "lang", "doc_id", F.lit(True))
    held = docs.select(packed(_rest(docs)), "text")
    return langid.identify(held, profiles).where(F.col("lang_pred") != REJECTED).select(*(F.col(c) if c == "text" else F.col("row")[c].alias(c) for c in docs.columns))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near-duplicates (similarity 0.8 or more on five-word shingles) stays: the least doc_id, and one row of it.

    Texts without words (nulls too) are one group.  A null doc_id comes first.  Repeated rows are copies; long texts are compared whole; an
    empty table stays empty; extra columns pass through under any name.
    """
    held = docs.select(packed(_rest(docs)), "text", F.struct("doc_id", *row_keys("doc_id", "text")).alias("id"))
    found = resemblance.near_duplicates(held.select("id", "text"), "id", "text")
    first = found.where(F.col("id") == F.col("component_id")).select("id.k1", "id.k2").distinct()
    kept = held.select("row", "text", "id.k1", "id.k2").join(first, ["k1", "k2"], "left_semi").dropDuplicates(["k1", "k2"])
    return kept.select(*(F.col(c) if c == "text" else F.col("row")[c].alias(c) for c in docs.columns))


def suffix_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without their repeated byte strings; a character cut by a span's edge becomes the replacement character.

    A null text becomes empty, n_chars (if there) the length of what is left; a text may end up empty, its row stays.  Repeated rows
    are repeats of each other; long texts are handled whole; an empty table stays empty; extra columns pass through under any name.
    """
    held = docs.select(packed(_rest(docs)), F.col("doc_id").alias("id"), "text")
    kept = substrings.remove_repeated_bytes(held, "id")
    text = F.make_valid_utf8(F.col("kept_bytes").cast("string"))
    new = {"text": text, "n_chars": F.length(text).cast("long")}
    return kept.select(*(new[c].alias(c) if c in new else F.col("row")[c].alias(c) for c in docs.columns))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the schedule takes them.

    Texts without words (nulls too) are never taken; null sources are one source; repeated rows count one by one; an empty table stays
    empty; extra columns pass through under any name.
    """
    return mixing.mix_sources(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of every row of the mix, with the scores of its best segmentations.  A null text has no pieces; every row stays."""
    own = pieces.encode_column(docs.select("doc_id", "source", "text"), keep=("pieces",), keep_text=False)
    return own.select("doc_id", "source", "n_pieces", "pieces", "score", "n_best_scores", "ids_sha256", "n_best_sha256", "round_trip")


STAGES = [("language_id", language_id), ("near_dedup", near_dedup), ("suffix_dedup", suffix_dedup), ("mix", mix), ("encode", encode)]

#: Shingle comparisons, suffix arrays and segmentations are beyond SQL; tests/llm/test_whole.py compares run() with a
#: brute-force version on a small corpus.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = Written(stage(spark, docs, sf_dir)).df
    return STAGES[-1][1](spark, docs, sf_dir)
