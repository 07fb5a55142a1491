"""The corpus pipeline: language ID, line dedup, near dedup, decontamination, packing.

Every stage takes (spark, docs, sf_dir) and returns what it keeps, with the columns of documents (the last: packed
pieces). Rows are told apart by doc_id.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm import decontaminate, language_id, line_dedup, near_dedup, packing
from prefrank.llm.common import materialise, table

NEAR_PERCENT = 80  # op4's contract of 85 is its own
LEAST_POSTERIOR = 0.3

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a language: null texts, texts without a letter, and texts for which no language stands out.

    A text's language stands out if its posterior is at least LEAST_POSTERIOR; equal chances among four languages are
    0.25. Where `lang` is null it becomes the predicted one; a given one stays. Rows of one doc_id stay if one of them
    does, a null doc_id included; an empty table gives an empty result.
    """
    found = language_id.identify(docs, language_id.LanguageModel.fit(docs))
    kept = found.where((F.col("lang_pred") != language_id.UNDETERMINED) & (F.col("score") >= LEAST_POSTERIOR))
    kept = kept.groupBy(F.col("doc_id").alias("__id")).agg(F.max_by("lang_pred", F.struct("score", "lang_pred")).alias("__lang"))
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("__id"))).withColumn("lang", F.coalesce("lang", "__lang")).select(docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the lines that a smaller doc_id holds; n_chars follows. Documents left without a line stay, empty. A null
    doc_id counts as after all others; an empty table gives an empty result."""
    return line_dedup.rewritten(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest doc_id of every group of near copies, linked at a similarity of 0.8 or more.

    Texts without words are copies of nothing and stay. Rows of one doc_id stay or go together; rows with a null doc_id
    count as one document after all others. An empty table gives an empty result.
    """
    kept = near_dedup.near_components(docs, NEAR_PERCENT).where("kept").select(F.col("doc_id").alias("__id")).distinct()
    return docs.join(kept, F.col("doc_id").eqNullSafe(F.col("__id")), "left_semi").select(docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no window of a benchmark item occurs; null and empty texts have no window and stay. All rows of a
    doc_id with a hit go, a null doc_id included. An empty table on either side drops nothing."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark", "item_id", "text"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Empty texts are a lone separator; repeated rows are packed once each; an empty table gives an empty result.
    """
    return packing.pack(docs)


STAGES: list[tuple[str, Stage]] = [
    ("language_id", keep_known_languages),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontaminate", drop_contaminated),
    ("packing", pack_sequences),
]

#: A trained score and a tokenizer have no SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each on what the one before it wrote."""
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = materialise(docs, f"stage-{name}")
    return docs
