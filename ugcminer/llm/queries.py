"""One registered query for each corpus operator, run over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ugcminer.llm import language_id, quality_model, quality_rules, revisits, simhash, source_mixing
from ugcminer.llm.main_text import main_text
from ugcminer.llm.nearest import embedding_neighbours
from ugcminer.llm.packing import pack
from ugcminer.llm.token_counts import count_tokens
from ugcminer.plans.runtime import load


def tokenizer_file(name: str) -> str:
    from ugcminer import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_neighbours(load(spark, sf_dir, "embeddings"))


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.language_report(load(spark, sf_dir, "documents"))


def op10_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(load(spark, sf_dir, "pages"))


def pages_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = language_id.train_language_model(load(spark, sf_dir, "documents"))
    return language_id.page_languages(load(spark, sf_dir, "pages"), model)


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.simhash_report(load(spark, sf_dir, "documents"))


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mixing.mix_report(load(spark, sf_dir, "documents"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(load(spark, sf_dir, "documents"), tokenizer_file("byte_bpe_50k.json"))


def op6_quality_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_model.quality_scores(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(load(spark, sf_dir, "documents"), tokenizer_file("word_bpe_49k.json"))


def op8_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return revisits.revisit_report(load(spark, sf_dir, "pages"))


def warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as op8_revisits, with the records written as WARC files and read back."""
    return revisits.revisit_report(load(spark, sf_dir, "pages"), through_files=True)


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.quality_report(load(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_nearest, op2_language_id, op3_simhash, op4_source_mixing, op5_token_counts, op6_quality_model, op7_packing, op8_revisits, op9_quality_rules, op10_main_text, pages_language_id, warc_revisits)}


def oracle_sql() -> dict[str, str]:
    return {"op4_source_mixing": source_mixing.ORACLE, "op8_revisits": revisits.ORACLE, "warc_revisits": revisits.ORACLE, "op9_quality_rules": quality_rules.ORACLE}
