"""Cleaning a corpus in stages, each one operator of keyroute.llm.

Quality rules drop rows, line dedup shortens texts, near-duplicate removal keeps one row of each group,
decontamination drops rows with benchmark passages, and the last stage adds each text's piece ids and
puts the text decoded from them in its place.

Defined results: each stage takes rows with nulls in any column, empty and very long texts, repeated rows, further
columns of any name, and no rows at all; what it does with them stands with it. All stages but the last return the
columns they got, in their order. A labels or benchmark table without rows drops nothing by itself.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from keyroute.llm import line_chunks, minmax_dedup, piece_codec, quality_rules, spaced_seeds
from keyroute.llm.queries import tokenizer
from keyroute.llm.store import written
from keyroute.llm.tables import table

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the base rule and the learned list keep. A null or empty text fails; repeated rows are judged alike."""
    return quality_rules.keep(docs, table(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, without repeated chunks of lines. Null and one-line texts stay as they are; repeated rows are cut alike."""
    return line_chunks.deduplicate(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies, that of smallest doc_id. Texts without words are alone and stay; of
    repeated rows one stays; a null id is larger than all others."""
    return minmax_dedup.deduplicate(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without a benchmark passage. Null and empty texts hold none; repeated rows are judged alike."""
    return spaced_seeds.clean(docs, table(spark, sf_dir, "benchmark"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with piece_ids. A null text stays null and has no ids; an empty one has none either."""
    return piece_codec.round_trip(docs, tokenizer("piece_bpe_32k.model"))


STAGES: list[tuple[str, Stage]] = [
    ("quality_rules", quality),
    ("line_dedup", lines),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("pieces", pieces),
]

#: SQL has no learned rules and no tokenizer; tests/llm compares with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), name)
    return docs
