"""Queries over the given tables, one for each corpus operator, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from semisort_engine.llm import decontamination, html_text, language, licences, packing, sharding, simhash, syncmers, token_files, url_filters
from semisort_engine.llm.common import table

Query = Callable[[SparkSession, str], DataFrame]


def op1_licence_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.licence_lines(table(spark, sf_dir, "documents"))


def op2_syncmer_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmers.edited_likeness(table(spark, sf_dir, "documents"))


def op3_window_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.packed_pieces(table(spark, sf_dir, "documents"))


def op4_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_simhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.components(table(spark, sf_dir, "documents"))


def op6_dated_url_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.filtered_pages(table(spark, sf_dir, "pages"), url_filters.list_log(spark))


def op7_minimax_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents"))


def op8_subword_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.predictions(table(spark, sf_dir, "documents"))


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.round_trip(table(spark, sf_dir, "documents"))


def op10_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages"))


def queries() -> dict[str, Query]:
    """``pipeline`` is added where corpus_pipeline.py is: see ``__spark_entry__``."""
    found = [
        op1_licence_lines,
        op2_syncmer_fingerprints,
        op3_window_packing,
        op4_benchmark_leaks,
        op5_simhash_components,
        op6_dated_url_lists,
        op7_minimax_shards,
        op8_subword_language,
        op9_token_files,
        op10_main_text,
    ]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {"op6_dated_url_lists": url_filters.SQL}
