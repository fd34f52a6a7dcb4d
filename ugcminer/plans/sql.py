"""SQL names: functions, table functions and views of the library."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ugcminer.functions import tree
from ugcminer.operators import dom
from ugcminer.operators.records import Extraction, page_sections
from ugcminer.plans.runtime import ship


def register(spark: SparkSession) -> None:
    """Register parse_dom, structure_of, the aggregate f1_score, page_records, html_tokens, and the pure SQL alpha_text, char_ngrams, url_host."""
    ship(spark)
    @F.pandas_udf(f"array<{dom.NODE}>")
    def parse_dom(col: pd.Series) -> pd.Series:
        return col.map(lambda h: dom._nodes(h))

    @F.pandas_udf("string")
    def structure_of(col: pd.Series) -> pd.Series:
        return col.map(lambda h: tree.structure_text(tree.parse(h)) if h else None)

    @udtf(returnType="section int, record int, node int, parent_record int, own_text string")
    class PageRecords:
        def eval(self, html: str, min_freq: int, min_size: int):
            t, found = page_sections(html, Extraction(min_freq=min_freq, min_size=min_size))
            for n, s in enumerate(found):
                for k, (i, p, x) in enumerate(zip(s.records, tree.nesting(t, s.records), tree.own_texts(t, s.records), strict=True)):
                    yield n, k, i, p, x

    @udtf(returnType="pos int, kind string, value string")
    class HtmlTokens:
        def eval(self, html: str):
            from ugcminer.functions.markup import tokens

            for k, (kind, what, _) in enumerate(tokens(html or "")):
                yield k, kind, what

    @F.pandas_udf("double")
    def f1_score(label: pd.Series, said: pd.Series) -> float:
        tp = int(((label == 1) & (said == 1)).sum())
        wrong = int((label != said).sum())
        return 2 * tp / (2 * tp + wrong) if tp or wrong else 0.0

    spark.udf.register("f1_score", f1_score)
    spark.udf.register("parse_dom", parse_dom)
    spark.udf.register("structure_of", structure_of)
    spark.udtf.register("page_records", PageRecords)
    spark.udtf.register("html_tokens", HtmlTokens)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION alpha_text(s STRING) RETURNS STRING RETURN lower(regexp_replace(s, '[^\\\\p{L}]+', ''))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION char_ngrams(s STRING, n INT) RETURNS ARRAY<STRING> RETURN CASE WHEN length(s) >= n THEN transform(sequence(1, length(s) - n + 1), i -> substring(s, i, n)) ELSE CAST(array() AS ARRAY<STRING>) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION url_host(u STRING) RETURNS STRING RETURN lower(regexp_replace(regexp_replace(regexp_extract(u, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1), '^.*@', ''), ':[0-9]*$', ''))")


def views(**frames: DataFrame) -> None:
    """Temporary views by name: dom_nodes, clickables, sections, records, comments, visits."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)
