"""Quality scores by a support vector machine on naive Bayes features, trained by dual coordinate descent.

Features are indicators of n-grams of a whole text, hashed to 2^``BITS`` slots: byte 4-grams, word 1- and 2-grams,
and 1- to 3-grams of word shapes (first and last character class, length class, and whether the word repeats the one
before it or any earlier one). Each indicator is scaled by its log-count ratio between the classes; rows are scaled to
unit length. The hinge-loss model is fitted in its dual, one coordinate at a time, and its margins are turned into
probabilities by a logistic curve fitted to margins of rows that their own fold did not train on.

The fit sees at most ``SAMPLE`` labelled rows, those with the smallest hashes of their key; every row is scored.
"""

from __future__ import annotations

import io
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.llm.token_counts import slices
from ugcminer.plans.runtime import ship

BITS = 18
SAMPLE = 4000
THRESHOLD = 0.3
_MIX = np.uint64(0x9E3779B97F4A7C15)  # odd; the golden ratio in 64 bits
_CLASS = np.full(256, 5, np.uint64)  # of a byte: 0 lower, 1 upper, 2 digit, 3 stop, 4 other sign, 5 not ASCII
_CLASS[33:127] = 4
_CLASS[ord("a") : ord("z") + 1] = 0
_CLASS[ord("A") : ord("Z") + 1] = 1
_CLASS[ord("0") : ord("9") + 1] = 2
for _c in b".,;:!?":
    _CLASS[_c] = 3
_POWER = np.cumprod(np.full(256, _MIX, np.uint64))
_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True


_SHAPE = np.zeros((256, 256), np.uint32)
_SHAPE += (_CLASS[:, None] * 6 + _CLASS[None, :]).astype(np.uint32)
_last = np.zeros(1 << BITS, np.int32)


def _slot(x: np.ndarray, kind: int) -> np.ndarray:
    """Hash to slots; arrays of 32-bit values stay 32-bit wide."""
    if x.dtype == np.uint32:
        return ((x ^ np.uint32(kind * 0x85EBCA6B & 0xFFFFFFFF)) * np.uint32(0x9E3779B1)) >> np.uint32(32 - BITS)
    return (((x ^ np.uint64(kind * 0xD1B54A32D192ED03 & (1 << 64) - 1)) * _MIX) >> np.uint64(64 - BITS)).astype(np.uint32)


def features(text: bytes) -> np.ndarray:
    """Distinct hashed features of a whole text, in no fixed order."""
    if not text:
        return np.zeros(0, np.uint32)
    b = np.frombuffer(text, np.uint8)
    found = []
    if len(b) >= 4:
        pad = text + bytes(-len(text) % 4 + 4)
        gram = np.empty(len(pad) - 4, np.uint32)
        for k in range(4):
            gram[k::4] = np.frombuffer(pad, "<u4", (len(pad) - 4) // 4, k)
        found.append(_slot(gram[: len(b) - 3], 4))
    edge = np.flatnonzero(np.diff(np.concatenate(([True], _SPACE[b], [True])).view(np.int8)))
    start, end = edge[::2], edge[1::2]
    if len(start):
        size = end - start
        byte = np.flatnonzero(~_SPACE[b])
        head = np.cumsum(size) - size
        power = _POWER if int(size.max()) <= len(_POWER) else np.cumprod(np.full(int(size.max()), _MIX, np.uint64))
        within = np.arange(len(byte)) - np.repeat(head, size)
        word = np.add.reduceat((b[byte] + np.uint64(1)) * power[within], head)
        found += [_slot(word, 5), _slot(word[:-1] * np.uint64(31) + word[1:], 6)]
        order = np.argsort(word, kind="stable")
        again = np.empty(len(word), np.uint32)
        again[order] = np.concatenate(([False], word[order[1:]] == word[order[:-1]]))
        shape = _SHAPE[b[start], b[end - 1]] * np.uint32(4) + np.minimum(size // 3, 3).astype(np.uint32)
        shape = shape * np.uint32(2) + again
        shape *= np.uint32(2)
        shape[1:] += word[1:] == word[:-1]
        run = shape
        for n in range(1, 4):
            found.append(_slot(run, 6 + n))
            run = run[:-1] * np.uint32(1021) + shape[n:] if len(run) > 1 else run[:0]
    if not found:
        return np.zeros(0, np.uint32)
    slot = np.concatenate(found)
    here = np.arange(len(slot), dtype=np.int32)
    _last[slot] = here
    return slot[_last[slot] == here]


def dual_descent(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, cost: float = 1.0, epochs: int = 10, seed: int = 7) -> np.ndarray:
    """Weights of the L1-hinge machine on sparse rows (indices, values) with labels +1 and -1."""
    w, alpha = np.zeros(1 << BITS), np.zeros(len(rows))
    square = np.array([float(v @ v) for _, v in rows])
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        moved = 0.0
        for i in rng.permutation(len(rows)):
            if square[i] == 0:
                continue
            at, v = rows[i]
            step = float(np.clip(alpha[i] - (y[i] * float(w[at] @ v) - 1) / square[i], 0, cost)) - alpha[i]
            if step:
                alpha[i] += step
                w[at] += step * y[i] * v
                moved = max(moved, abs(step))
        if moved < 1e-3:
            break
    return w


def ratios(found: list[np.ndarray], y: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    """Log-count ratio of each feature between the classes."""
    counts = [np.full(1 << BITS, smooth), np.full(1 << BITS, smooth)]
    for at, label in zip(found, y, strict=True):
        counts[int(label > 0)][at] += 1
    return np.log(counts[1] / counts[1].sum()) - np.log(counts[0] / counts[0].sum())


def scaled(at: np.ndarray, ratio: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    v = ratio[at]
    n = float(np.sqrt(v @ v))
    return at, v / n if n else v


def logistic_curve(margin: np.ndarray, positive: np.ndarray) -> tuple[float, float]:
    """(a, b) of 1 / (1 + exp(-(a m + b))), with smoothed targets, by Newton steps."""
    n1, n0 = positive.sum(), (~positive).sum()
    t = np.where(positive, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    x = np.c_[margin, np.ones(len(margin))]
    ab = np.array([1.0, 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ ab, -30, 30)))
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-6 * np.eye(2)
        step = np.linalg.solve(h, x.T @ (t - p))
        ab += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return float(ab[0]), float(ab[1])


class QualityModel:
    def __init__(self, weight: np.ndarray, ratio: np.ndarray, a: float, b: float):
        self.weight, self.ratio, self.a, self.b = weight, ratio, a, b
        self.pair = np.c_[weight * ratio, ratio * ratio]

    @classmethod
    def fit(cls, texts: list[bytes], label: np.ndarray, folds: int = 3, cost: float = 1.0) -> "QualityModel":
        """Without rows of both classes, every score is the smoothed share of label 1."""
        y = np.where(np.asarray(label) > 0, 1.0, -1.0)
        n1, n0 = int((y > 0).sum()), int((y < 0).sum())
        prior = float(np.log((n1 + 1) / (n0 + 1)))
        if min(n1, n0) < folds:
            return cls(np.zeros(1 << BITS), np.zeros(1 << BITS), 0.0, prior)
        found = [features(t).astype(np.intp) for t in texts]
        margin, fold = np.zeros(len(y)), np.arange(len(y)) % folds

        def machine(use: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            r = ratios([found[i] for i in use], y[use])
            return dual_descent([scaled(found[i], r) for i in use], y[use], cost), r

        for k in range(folds):
            w, r = machine(np.flatnonzero(fold != k))
            for i in np.flatnonzero(fold == k):
                at, v = scaled(found[i], r)
                margin[i] = w[at] @ v
        w, r = machine(np.arange(len(y)))
        return cls(w, r, *logistic_curve(margin, y > 0))

    def score(self, text: bytes) -> float:
        dot, square = self.pair[features(text)].sum(axis=0).tolist()
        margin = dot / math.sqrt(square) if square > 0 else 0.0
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.a * margin + self.b))))

    def dumps(self) -> bytes:
        out = io.BytesIO()
        np.savez_compressed(out, weight=self.weight.astype(np.float32), ratio=self.ratio.astype(np.float32), curve=np.array([self.a, self.b]))
        return out.getvalue()

    @classmethod
    def loads(cls, data: bytes) -> "QualityModel":
        z = np.load(io.BytesIO(data))
        return cls(z["weight"].astype(float), z["ratio"].astype(float), *z["curve"].tolist())


def held_out(key: Column) -> Column:
    """Rows that never train: crc32 of the key as text, modulo 5, is 0. A null key counts as empty text."""
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, key: str = "doc_id", label: str = "quality", sample: int = SAMPLE) -> bytes:
    """Fit on at most ``sample`` labelled rows that are not held out, in one task; the model is about 1 MB.

    Rows with a null key, label or text don't train; of repeated label rows the smallest label counts.
    """
    ship(docs.sparkSession)
    picked = labels.filter(F.col(key).isNotNull() & F.col(label).isNotNull() & ~held_out(F.col(key))).groupBy(F.col(key).alias("__k")).agg(F.min(label).cast("int").alias("__y"))
    picked = picked.orderBy(F.xxhash64("__k"), "__k").limit(sample)
    rows = docs.filter(F.col("text").isNotNull()).select(F.col(key).alias("__d"), F.col("text").cast("binary").alias("__t")).join(F.broadcast(picked), F.col("__d") == F.col("__k"))
    rows = rows.select("__k", "__t", "__y").repartition(1).sortWithinPartitions("__k", "__t")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts, y = [], []
        for b in batches:
            texts += b.column("__t").to_pylist()
            y += b.column("__y").to_pylist()
        yield pa.RecordBatch.from_pydict({"model": pa.array([QualityModel.fit(texts, np.array(y)).dumps()], pa.binary())})

    model = rows.mapInArrow(kernel, "model binary").first()
    return model["model"] if model else QualityModel.fit([], np.zeros(0)).dumps()


def score_documents(docs: DataFrame, model: bytes, key: str = "doc_id", text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """key, held_out, score and predicted for every row; null texts are scored as empty, repeated rows alike."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    src = docs.select(key, held_out(F.col(key)).alias("held_out"), F.coalesce(F.col(text), F.lit("")).cast("binary").alias("__t"))
    out = T.StructType([f for f in src.schema if f.name != "__t"]).add("score", T.DoubleType()).add("predicted", T.IntegerType())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = QualityModel.loads(shared.value)
        for whole in batches:
            for b in slices(whole, "__t", 8 << 20):
                s = np.array([m.score(t) for t in b.column("__t").to_pylist()])
                yield pa.RecordBatch.from_pydict({key: b.column(key), "held_out": b.column("held_out"), "score": s, "predicted": (s >= threshold).astype(np.int32)})

    return src.mapInArrow(kernel, out)


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score_documents(docs, train(docs, labels))
