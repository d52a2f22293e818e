"""The ten operators as driver queries, with production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from quorate import runtime


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import langid

    return langid.identify(runtime.load(spark, sf_dir, "documents"))


def op2_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import pii

    return pii.find(runtime.load(spark, sf_dir, "documents"))


def op3_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import html_text

    return html_text.extract(runtime.load(spark, sf_dir, "pages"))


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each document and distinct candidate; the candidate itself appears as a digest."""
    from quorate.llm import secret_scan

    return secret_scan.findings(runtime.load(spark, sf_dir, "documents"))


def op5_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import media

    return media.media_features(media.store_texts(runtime.load(spark, sf_dir, "documents")))


def op9_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each document and benchmark item found in it: the nearest passage."""
    from quorate.llm import decontamination

    return decontamination.matches(runtime.load(spark, sf_dir, "documents"), runtime.load(spark, sf_dir, "benchmark"))


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import packing

    return packing.pack(runtime.load(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import toxicity

    docs = runtime.load(spark, sf_dir, "documents")
    return toxicity.scores(docs, toxicity.train(docs, runtime.load(spark, sf_dir, "labels")))


def op7_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import suffix_dedup

    return suffix_dedup.remove_repeats(runtime.load(spark, sf_dir, "documents"))


def op8_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quorate.llm import minmax

    return minmax.groups(runtime.load(spark, sf_dir, "documents"), shingle=3, percent=85)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    own = [op1_language_id, op2_pii, op3_html_extraction, op4_secret_scan, op5_media_columns, op6_toxicity, op7_suffix_array_dedup, op8_minhash_near_dedup, op9_benchmark_decontamination, op10_best_fit_packing]
    return {f.__name__: f for f in own}


def oracle_sql() -> dict[str, str]:
    return {}
