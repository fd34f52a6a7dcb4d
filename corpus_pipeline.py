"""Corpus preparation: quality rules, language, near-duplicates, mixture, packing.

Each stage takes the documents that the stage before has kept. A stage's result is written as Parquet before the next
one starts; scratch tables of earlier stages are deleted then.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ugcminer.llm.language_id import language_filter
from ugcminer.llm.packing import pack
from ugcminer.llm.quality_rules import quality_filter
from ugcminer.llm.queries import tokenizer_file
from ugcminer.llm.simhash import simhash_dedup
from ugcminer.llm.source_mixing import mix_documents
from ugcminer.plans.runtime import load, materialise, release

SCRATCH = "pipeline"


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents inside the fences of their language and source."""
    release(spark, SCRATCH)
    return quality_filter(docs, tag=SCRATCH)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a sure language, which becomes their ``lang``."""
    release(spark, SCRATCH)
    return language_filter(docs, tag=SCRATCH)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies."""
    release(spark, SCRATCH)
    return simhash_dedup(docs, tag=SCRATCH)


def source_mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The training stream: documents as often as the mix takes them, by position."""
    release(spark, SCRATCH)
    return mix_documents(docs, tag=SCRATCH)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 2,048 tokens."""
    release(spark, SCRATCH)
    return pack(docs, tokenizer_file("word_bpe_49k.json"))


STAGES = [("quality_rules", quality_rules), ("language_id", language_id), ("near_duplicates", near_duplicates), ("source_mixture", source_mixture), ("packing", packing)]

#: The byte n-gram model and the tokenizer have no SQL form; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole ``documents`` table."""
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = materialise(docs, f"{SCRATCH} {k}")
            release(spark, f"{SCRATCH} {k - 1}")
    return docs
