"""The registered queries of this subpackage, and SQL where SQL expresses them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import line_chunks, maxent_lm, minmax_dedup, oracle, piece_codec, quality_rules, range_coder, spaced_seeds, suffix_radix, token_counts, window_index
from .store import fresh_path
from .tables import table

Query = Callable[[SparkSession, str], DataFrame]


def tokenizer(name: str) -> str:
    from keyroute import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_maxent_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maxent_lm.score(table(spark, sf_dir, "documents"))


def op2_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minmax_dedup.near_duplicates(table(spark, sf_dir, "documents"), minmax_dedup.Similarity(words=3, percent=85))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.json"), token_counts.fresh_cache(spark), batches=2)


def op8_range_coder(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "token-ids")
    range_coder.write_ids(table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.json"), 2, path)
    return range_coder.read_ids(spark, path)


def op4_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spaced_seeds.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_line_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_chunks.report(table(spark, sf_dir, "documents"))


def op5_window_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return window_index.report(table(spark, sf_dir, "documents"))


def op6_suffix_radix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_radix.report(table(spark, sf_dir, "documents"))


def op9_piece_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_codec.report(table(spark, sf_dir, "documents"), tokenizer("piece_bpe_32k.model"))


def op7_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES: dict[str, Query] = {
    "op1_maxent_lm": op1_maxent_lm,
    "op2_minmax_dedup": op2_minmax_dedup,
    "op3_token_counts": op3_token_counts,
    "op4_spaced_seeds": op4_spaced_seeds,
    "op5_window_index": op5_window_index,
    "op6_suffix_radix": op6_suffix_radix,
    "op7_quality_rules": op7_quality_rules,
    "op8_range_coder": op8_range_coder,
    "op9_piece_codec": op9_piece_codec,
    "op10_line_chunks": op10_line_chunks,
}

#: The others have no SQL: a trained model, learned rules, tokenizers.
ORACLE_SQL: dict[str, str] = oracle.SQL
