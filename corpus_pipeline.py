"""A corpus pipeline: quality, language, fuzzy line dedup, near-dedup, packing. Each stage is written and read again.

All stages take null and empty texts, null and repeated ids, empty tables and further columns: a null text is scored as an
empty one, has no language and goes with the second stage; a row with a null id keeps its lines and is no copy of another;
rows that repeat an id share the fate of their lines and copies. An empty table gives no rows.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from packdex import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from packdex.llm import language_id, line_dedup, near_dups, packing, quality
from packdex.llm.common import stored, table

#: Least score that a document must reach to stay: the chance of quality 1, and the main language's share of letters.
LEAST_QUALITY, LEAST_LANGUAGE = quality.THRESHOLD, 0.5
#: Similarity of five-word shingle sets, in per cent, from which documents are near duplicates.
SIMILAR = 80


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier, fitted to the labels among them, doesn't reject."""
    labels = table(spark, sf_dir, "labels", "doc_id", "quality")
    return quality.accepted(docs, quality.fit(docs, labels), least=LEAST_QUALITY)


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents mostly in one learned language; those without a letter go."""
    return language_id.accepted(docs, language_id.fit(docs), least=LEAST_LANGUAGE)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with one occurrence of each group of similar lines; n_chars follows the text."""
    lines, removed = (f"__{x}_{uuid.uuid4().hex}" for x in ("lines", "removed"))
    done = line_dedup.dedup_lines(docs, n_lines_col=lines, n_removed_col=removed)
    n_chars = F.when(F.col(removed) > 0, F.length("text").cast("bigint")).otherwise(F.col("n_chars"))
    return done.withColumn("n_chars", n_chars).select(*docs.columns)


def near_dup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return near_dups.one_of_each(docs, SIMILAR)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each piece of a document, with its place in a sequence of at most 1024 tokens."""
    cut_texts = packing.pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)
    return packing.pack(cut_texts).withColumnRenamed("id", "doc_id")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", quality_stage),
    ("language", language_stage),
    ("line_dedup", line_stage),
    ("near_dedup", near_dup_stage),
    ("packing", packing_stage),
]

#: Not expressible: the classifier, the language model and best-fit packing have no SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
