"""Queries of the training-data operators: production parameters over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from stopaudit.llm.common import load


def byte_vocabulary() -> str:
    """Path of the public byte-level vocabulary; operators take any path."""
    from stopaudit import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_template_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.html import extract_pages

    return extract_pages(load(spark, sf_dir, "pages", "page_id", "url", "html"))


def op2_robust_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.quality import quality

    return quality(load(spark, sf_dir, "documents", "doc_id", "text", "lang", "source"))


def op3_language_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.language import fit_language, identify

    docs = load(spark, sf_dir, "documents", "doc_id", "text", "lang")
    return identify(docs, fit_language(docs))


def op4_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.substrings import remove_repeats

    return remove_repeats(load(spark, sf_dir, "documents", "doc_id", "text"), window=35)


def op5_minimax_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.shards import minimax_shards

    return minimax_shards(load(spark, sf_dir, "documents", "doc_id", "text"), shards=24)


def op6_simhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.simhash import simhash_components

    return simhash_components(load(spark, sf_dir, "documents", "doc_id", "text"), words=3, radius=3)


def op7_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.decontaminate import find_leaks

    return find_leaks(load(spark, sf_dir, "documents", "doc_id", "text"), load(spark, sf_dir, "benchmark", "item_id", "text"))


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.token_files import token_files

    return token_files(load(spark, sf_dir, "documents", "doc_id", "text"), byte_vocabulary(), end_id=0)


def op9_bpe_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.bpe import encode_decode

    return encode_decode(load(spark, sf_dir, "documents", "doc_id", "text"), byte_vocabulary())


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from stopaudit.llm.toxicity import fit_toxicity, score_toxicity

    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    return score_toxicity(docs, fit_toxicity(docs, load(spark, sf_dir, "labels", "doc_id", "toxic")))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """Query of each operator."""
    found = [op1_template_extraction, op2_robust_quality, op3_language_spans, op4_repeated_passages, op5_minimax_shards, op6_simhash_components, op7_benchmark_leaks, op8_token_files, op9_bpe_roundtrip, op10_toxicity]
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    """SQL twins; the operators here are tested against brute force instead."""
    return {}
