"""Shapes of the operators' plans, and what holds for all of them."""

import pytest
from pyspark.sql import functions as F

from ugcminer.llm import packing, quality_rules, simhash, token_counts
from ugcminer.llm.queries import queries, tokenizer_file

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_quality_rules_are_native(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    text = plan(quality_rules.with_counts(docs)) + plan(quality_rules.quality_report(docs))
    assert not any(w in text for w in ("Python", "Arrow", "Pandas", "Cartesian"))


def test_token_counts_need_no_exchange(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    text = plan(token_counts.count_tokens(docs, tokenizer_file("byte_bpe_50k.json")))
    assert "Exchange" not in text and "MapInArrow" in text and "lang" not in text


def test_packing_shuffles_once(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    text = plan(packing.pack(docs, tokenizer_file("word_bpe_49k.json"), rows=200))
    assert text.count("Exchange") == 1 and "Cartesian" not in text


def test_links_are_routed_not_crossed(spark):
    prints = simhash.fingerprints(spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text"), drop_text=True)
    text = plan(simhash.near_links(prints.select("__fp").distinct(), count=100))
    assert "Cartesian" not in text and "NestedLoop" not in text and "hashpartitioning(__shard" in text


@pytest.mark.parametrize("name", [n for n in queries() if n.startswith("op") and n not in ("op1_nearest", "op8_revisits", "op10_main_text")])
def test_one_row_a_document_and_reruns_agree(spark, name):
    first, again = queries()[name](spark, SF), queries()[name](spark, SF)
    assert first.select("doc_id").distinct().count() == 200
    if name != "op7_packing":
        assert first.count() == 200
    same = lambda df: df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64(*df.columns))).first()
    assert same(first) == same(again)
