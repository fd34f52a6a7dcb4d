"""Classifiers: the linear n-gram model, its factorised form, and the baselines. Any scorer can take their place."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from typing import Protocol

import numpy as np
import pyarrow as pa
from pyspark.ml.classification import LinearSVC, LogisticRegression
from pyspark.ml.feature import IDF, CountVectorizerModel, RegexTokenizer, StandardScaler
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.functions.text import keyword_match
from ugcminer.operators.features import BUCKETS, ngram_bags, vectorise
from ugcminer.plans.runtime import ship

FOLDS = 10


class ElementClassifier(Protocol):
    """What the pipeline asks of a classifier: ``fit`` a labelled frame, then ``score`` adds a probability column."""

    def fit(self, df: DataFrame) -> "ElementClassifier": ...

    def score(self, df: DataFrame) -> DataFrame: ...


class NgramLinear:
    """Linear model on L1-normalised character n-gram counts with logistic loss.

    With two classes, a rank-constrained model of mean n-gram embeddings is this same class of functions (any weight
    vector is the product of an embedding table and a two-row output layer), so it is fitted directly.
    """

    def __init__(self, text: Column, n: int = 3, buckets: int = BUCKETS, reg: float = 1e-5, epochs: int = 20, boundary: str = "none", label: str = "label"):
        self.text, self.n, self.buckets, self.reg, self.epochs, self.boundary, self.label, self.model = text, n, buckets, reg, epochs, boundary, label, None

    def vectors(self, df: DataFrame) -> DataFrame:
        """Hashing learns nothing, so cross-validation makes the vectors once, before the folds."""
        return df if "__x" in df.columns else vectorise(ngram_bags(df, self.text, self.n, self.boundary, "__grams"), "__grams", self.buckets, "__x").drop("__grams")

    def fit(self, df: DataFrame) -> "NgramLinear":
        self.model = LogisticRegression(featuresCol="__x", labelCol=self.label, regParam=self.reg, maxIter=self.epochs, probabilityCol="__p", rawPredictionCol="__r", predictionCol="__c").fit(self.vectors(df))
        return self

    def score(self, df: DataFrame) -> DataFrame:
        return self.model.transform(self.vectors(df)).withColumn("probability", vector_to_array("__p")[1]).drop("__x", "__p", "__r", "__c")

    prepare = vectors


class FactorisedNgram:
    """The rank-constrained form: mean of ``dim``-dimensional n-gram embeddings, then softmax over the classes.

    Full-batch gradients with adaptive steps: each epoch, every partition sends one gradient (size of the model), which
    the driver adds up. For more than two classes the rank constraint matters.
    """

    def __init__(self, text: Column, classes: Sequence[str], dim: int = 8, n: int = 3, buckets: int = 1 << 12, epochs: int = 40, rate: float = 0.3, seed: int = 1, label: str = "label"):
        self.text, self.classes, self.dim, self.n, self.buckets, self.epochs, self.rate, self.seed, self.label = text, list(classes), dim, n, buckets, epochs, rate, seed, label
        self.a = self.v = None

    def slots(self, df: DataFrame) -> DataFrame:
        grams = ngram_bags(df, self.text, self.n, out="__grams")
        return grams.withColumn("__i", F.transform("__grams", lambda g: F.pmod(F.xxhash64(g), F.lit(self.buckets)).cast("int"))).drop("__grams")

    def fit(self, df: DataFrame) -> "FactorisedNgram":
        ship(df.sparkSession)
        shape = (self.buckets, self.dim)
        self.a, self.v = np.random.default_rng(self.seed).normal(0, 0.5, shape), np.zeros((self.dim, len(self.classes)))
        y = F.array_position(F.array(*map(F.lit, self.classes)), F.col(self.label).cast("string")) - 1
        rows = self.slots(df).select(y.cast("int").alias("y"), F.col("__i").alias("i")).filter("y >= 0 AND size(i) > 0").persist()
        sum_a, sum_v = np.full(shape, 1e-8), np.full(self.v.shape, 1e-8)
        try:
            for _ in range(self.epochs):
                model = df.sparkSession.sparkContext.broadcast((self.a, self.v))
                sums = rows.mapInArrow(lambda batches, m=model: _gradients(batches, *m.value), "g binary").collect()  # one row a partition
                total = np.sum([np.frombuffer(bytes(r["g"])) for r in sums], axis=0)
                n = max(1.0, total[-1])
                da, dv = total[: self.a.size].reshape(shape) / n, total[self.a.size : -1].reshape(self.v.shape) / n
                sum_a, sum_v = sum_a + da * da, sum_v + dv * dv
                self.a = self.a - self.rate * da / np.sqrt(sum_a)
                self.v = self.v - self.rate * dv / np.sqrt(sum_v)
                model.unpersist()
        finally:
            rows.unpersist()
        return self

    def score(self, df: DataFrame) -> DataFrame:
        """Adds ``predicted``, and with two classes ``probability`` of the second. Rows without n-grams score as a tie."""
        ship(df.sparkSession)
        table = df.sparkSession.sparkContext.broadcast(self.a @ self.v)

        src = self.slots(df)
        classes = self.classes
        two = len(classes) == 2
        fields = [f for f in src.schema if f.name not in ("__i", "predicted", "probability")]
        out = T.StructType([*fields, T.StructField("predicted", T.StringType())] + [T.StructField("probability", T.DoubleType())] * two)

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            w = table.value
            for b in batches:
                z = np.array([w[np.array(i, int)].mean(axis=0) if i else np.zeros(w.shape[1]) for i in b.column("__i").to_pylist()]).reshape(b.num_rows, -1)
                e = np.exp(z - z.max(axis=1, keepdims=True)) if b.num_rows else z
                cols = [b.column(f.name) for f in fields] + [pa.array([classes[k] for k in z.argmax(axis=1)] if b.num_rows else [], pa.string())]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(e[:, -1] / e.sum(axis=1), pa.float64())] * two, out.names)

        return src.mapInArrow(kernel, out)


def _gradients(batches: Iterator[pa.RecordBatch], a: np.ndarray, v: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Sums of the gradients of one partition, and its number of rows."""
    da, dv, n = np.zeros_like(a), np.zeros_like(v), 0
    for b in batches:
        for y, i in zip(b.column("y").to_pylist(), b.column("i").to_pylist(), strict=True):
            i = np.array(i, int)
            h = a[i].mean(axis=0)
            z = h @ v
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y] -= 1
            dv += np.outer(h, p)
            np.add.at(da, i, v @ p / len(i))
            n += 1
    yield pa.RecordBatch.from_pydict({"g": pa.array([np.r_[da.ravel(), dv.ravel(), n].tobytes()], pa.binary())})


class TfidfSvm:
    """Terms of the HTML source, TF-IDF over the ``top`` most frequent terms of the training rows, linear SVM."""

    def __init__(self, source: Column, top: int = 25, label: str = "label"):
        self.source, self.top, self.label = source, top, label

    def terms(self, df: DataFrame) -> DataFrame:
        return df if "__t" in df.columns else RegexTokenizer(inputCol="__s", outputCol="__t", pattern="\\p{L}+", gaps=False).transform(df.withColumn("__s", F.coalesce(self.source, F.lit(""))))

    prepare = terms

    def fit(self, df: DataFrame) -> "TfidfSvm":
        rows = self.terms(df)
        self.words = [r["w"] for r in top_terms(rows.select(F.explode("__t").alias("w")), self.top).collect()]
        self.counter = CountVectorizerModel.from_vocabulary(self.words or ["\u0000"], inputCol="__t", outputCol="__c")
        counted = self.counter.transform(rows)
        self.idf = IDF(inputCol="__c", outputCol="__x").fit(counted)
        self.svm = LinearSVC(featuresCol="__x", labelCol=self.label, maxIter=15, regParam=1e-3, rawPredictionCol="__r", predictionCol="__p").fit(self.idf.transform(counted))
        return self

    def score(self, df: DataFrame) -> DataFrame:
        out = self.svm.transform(self.idf.transform(self.counter.transform(self.terms(df))))
        return out.withColumn("probability", F.col("__p")).drop("__s", "__t", "__c", "__x", "__r", "__p")


def top_terms(words: DataFrame, top: int = 25) -> DataFrame:
    """The most frequent terms; ties by term."""
    return words.groupBy("w").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "w").limit(top)


class BlockSvm:
    """Linear SVM on the 14 block features of a section."""

    def __init__(self, label: str = "label"):
        self.label = label

    def fit(self, df: DataFrame) -> "BlockSvm":
        rows = df.withColumn("__b", array_to_vector("block"))
        self.scaler = StandardScaler(inputCol="__b", outputCol="__x", withMean=True).fit(rows)
        self.svm = LinearSVC(featuresCol="__x", labelCol=self.label, maxIter=15, regParam=1e-3, rawPredictionCol="__r", predictionCol="__p").fit(self.scaler.transform(rows))
        return self

    def score(self, df: DataFrame) -> DataFrame:
        out = self.svm.transform(self.scaler.transform(df.withColumn("__b", array_to_vector("block"))))
        return out.withColumn("probability", F.col("__p")).drop("__b", "__x", "__r", "__p")


class Keywords:
    """Untrained: the element's visible text holds a keyword of its language."""

    def __init__(self, text: str = "text", lang: str = "lang"):
        self.text, self.lang = text, lang

    def fit(self, df: DataFrame) -> "Keywords":
        return self

    def score(self, df: DataFrame) -> DataFrame:
        return df.withColumn("probability", keyword_match(F.col(self.text), F.col(self.lang)).cast("double"))


class DateStrings:
    """Untrained: a section is comments if enough of its records hold a date."""

    def __init__(self, ratio: float = 0.5):
        self.ratio = ratio

    def fit(self, df: DataFrame) -> "DateStrings":
        return self

    def score(self, df: DataFrame) -> DataFrame:
        return df.withColumn("probability", (F.col("block")[1] >= self.ratio).cast("double"))


def fold_of(host: Column, folds: int = FOLDS) -> Column:
    """Fold of a host by digest: no host is in two folds, and no table of hosts is needed."""
    return (F.conv(F.substring(F.md5(host), 1, 8), 16, 10).cast("long") % folds).cast("int")


def balanced_folds(df: DataFrame, host: str = "host", folds: int = FOLDS) -> DataFrame:
    """(host, fold): hosts in order of size dealt out and back; one row a host."""
    from pyspark.sql import Window

    rank = F.row_number().over(Window.orderBy(F.desc("n"), host)) - 1
    turn = rank % (2 * folds)
    return df.groupBy(host).agg(F.count(F.lit(1)).alias("n")).withColumn("fold", F.when(turn < folds, turn).otherwise(2 * folds - 1 - turn).cast("int")).select(host, "fold", "n")


def cross_validate(df: DataFrame, make: Callable[[], ElementClassifier], folds: int = FOLDS, host: str = "host", threshold: float = 0.5, partitions: int | None = None, parallel: int = 5) -> DataFrame:
    """Held-out scores of all rows: each fold is scored by a model fitted on the other folds' hosts. ``df`` is cached.

    A classifier's ``prepare``, which must learn nothing, runs once on all rows. A small set trains faster in a few
    ``partitions``, as each iteration is a job over all of them.
    """
    rows = getattr(make(), "prepare", lambda x: x)(df.withColumn("fold", fold_of(F.col(host), folds)))
    rows = (rows.repartition(partitions) if partitions else rows).cache()
    used = [r["fold"] for r in rows.select("fold").distinct().orderBy("fold").collect()]
    # Folds are fitted side by side: small jobs that leave most of a cluster idle one by one.
    with ThreadPoolExecutor(max(1, min(len(used), parallel))) as pool:
        models = list(pool.map(lambda k: make().fit(rows.filter(F.col("fold") != k)), used))
    out = None
    for k, model in zip(used, models, strict=True):
        part = model.score(rows.filter(F.col("fold") == k))
        out = part if out is None else out.unionByName(part)
    return out.withColumn("predicted", (F.col("probability") >= threshold).cast("int"))
