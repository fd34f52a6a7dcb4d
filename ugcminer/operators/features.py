"""Feature bags of elements and sections, and their hashed vectors."""

from __future__ import annotations

from pyspark.ml.feature import HashingTF, Normalizer
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ugcminer.functions.text import alpha_text, char_ngrams, letters

BUCKETS = 1 << 18


def element_text(boundary: str = "none", use_attrs: bool = True) -> Column:
    """Feature text of a clickable element (columns text, attrs)."""
    values = F.transform("attrs", lambda a: a["v"]) if use_attrs else F.array().cast("array<string>")
    return alpha_text(F.col("text"), values, boundary)


def section_text(mode: str = "attr", boundary: str = "none") -> Column:
    """Feature text of a section: attribute values only, or with the visible text (``text+attr``)."""
    gap = " " if boundary == "space" else ""
    if mode == "attr":
        return letters(F.col("attr_text"), gap)
    own = F.array_join(F.transform("records", lambda r: r["own_text"]), " ")
    return letters(F.concat_ws(" ", "attr_text", own), gap)


def ngram_bags(df: DataFrame, text: Column, n: int = 3, boundary: str = "none", out: str = "grams") -> DataFrame:
    return df.withColumn(out, char_ngrams(text, n, "\n" if boundary == "value" else None))


def vectorise(df: DataFrame, grams: str = "grams", buckets: int = BUCKETS, out: str = "features") -> DataFrame:
    """Hashed counts of a bag, scaled to sum 1: the mean of its n-gram embeddings, if those are unit vectors."""
    h = HashingTF(inputCol=grams, outputCol="__tf", numFeatures=buckets).transform(df)
    return Normalizer(p=1.0, inputCol="__tf", outputCol=out).transform(h).drop("__tf")
