"""Language identification by Bayesian evidence fusion.

For each language l the log posterior of a row adds up
* the text: mean log-likelihood of its byte 3-grams times min(their number, ``TEXT_GRAMS``), as neighbouring grams
  are not independent;
* the declared markup language d: P(d | l) = ``TRUST`` if d = l, and the rest spread evenly over the others;
* the address suffix (country code, or a language code in the path), likewise with ``SUFFIX_TRUST``;
* the host's prior, smoothed towards its domain, that towards its suffix, and that towards all rows. The counts
  behind it are grouped sums of the posteriors that the other evidence gives.

Every language that at least ``MIN_ROWS`` rows declare is a class, however many there are. The 3-gram model is fitted on
at most about ``PER_LANGUAGE`` declared rows of each, chosen by a hash; all rows enter the host priors, and all are decided.

The texts are read once, in one Arrow pass that adds up all evidence of a row in numpy and hands on one short array. Hosts
with over 1 / ``HOT`` of all rows are at most ``HOT``, so their priors are broadcast; all other hosts join by a shuffle.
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
from ugcminer.plans.runtime import materialise, ship

BITS = 16
PER_LANGUAGE, MIN_ROWS = 2000, 20
HOT = 1024
TEXT_GRAMS = 50
TRUST, SUFFIX_TRUST = 0.9, 0.8
STRENGTH = 20.0
MIN_PROBABILITY = 0.6
#: Languages that country suffixes hint at.
SUFFIX_LANGUAGE = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "uk": "en", "us": "en", "ie": "en", "au": "en", "it": "it", "pt": "pt", "br": "pt", "nl": "nl", "pl": "pl", "se": "sv", "dk": "da", "no": "no", "fi": "fi", "cz": "cs", "ru": "ru", "jp": "ja", "cn": "zh", "kr": "ko", "tr": "tr", "gr": "el"}
_FOLD = np.full(256, 32, np.uint8)  # letters in lower case, bytes of other alphabets as they are, all else as space
_FOLD[128:] = np.arange(128, 256)
_FOLD[97:123] = np.arange(97, 123)
_FOLD[65:91] = np.arange(97, 123)


def grams(text: bytes) -> np.ndarray:
    """Hashed byte 3-grams of the folded text, each at its place; none that begins with two spaces."""
    b = _FOLD[np.frombuffer(b" " + text + b" ", np.uint8)]
    upper = (b[:-1] == 0xC3) & (b[1:] >= 0x80) & (b[1:] <= 0x9E) & (b[1:] != 0x97)
    b[1:][upper] += 32
    w = b.astype(np.uint32)
    g = w[:-2] << np.uint32(16) | w[1:-1] << np.uint32(8) | w[2:]
    g = g[(b[:-2] != 32) | (b[1:-1] != 32)]
    return (g * np.uint32(0x9E3779B1)) >> np.uint32(32 - BITS)


class GramModel:
    """Log-probabilities of hashed grams in each language."""

    def __init__(self, languages: list[str], table: np.ndarray):
        self.languages, self.table = languages, table

    @classmethod
    def of_counts(cls, counts: dict[str, np.ndarray], smooth: float = 0.5) -> "GramModel":
        names = sorted(counts)
        rows = [np.log((counts[n] + smooth) / (counts[n].sum() + smooth * (1 << BITS))) for n in names]
        return cls(names, np.stack(rows, axis=1).astype(np.float32) if rows else np.zeros((1 << BITS, 0), np.float32))

    def mean(self, text: bytes) -> tuple[int, list[float]]:
        g = grams(text)
        if not len(g):
            return 0, [0.0] * len(self.languages)
        return len(g), self.table[g].mean(axis=0, dtype=np.float64).tolist()

    def dumps(self) -> bytes:
        out = io.BytesIO()
        np.savez(out, table=self.table, names=np.array(self.languages, dtype=np.str_))
        return out.getvalue()

    @classmethod
    def loads(cls, data: bytes) -> "GramModel":
        z = np.load(io.BytesIO(data))
        return cls(z["names"].tolist(), z["table"])


def primary(tag: Column) -> Column:
    """Primary subtag in lower case: en-US, EN_us and en give en; empty gives null."""
    code = F.lower(F.regexp_extract(F.trim(tag), "^([A-Za-z]{2,8})", 1))
    return F.when(code != "", code)


def train_language_model(rows: DataFrame, text: str = "text", declared: str = "lang", key: str = "doc_id", per_language: int = PER_LANGUAGE, min_rows: int = MIN_ROWS) -> GramModel:
    """Fit on a bounded hash sample of the rows of each language that at least ``min_rows`` rows declare (if none: of all)."""
    ship(rows.sparkSession)
    src = rows.select(primary(F.col(declared)).alias("l"), F.col(text).alias("t"), F.col(key).alias("k")).filter(F.col("l").isNotNull())
    sizes = src.groupBy("l").count().collect()  # a row a language
    sizes = [r for r in sizes if r["count"] >= min_rows] or sizes
    if not sizes:
        return GramModel.of_counts({})
    share = F.try_element_at(F.create_map(*(F.lit(x) for r in sizes for x in (r["l"], min(1.0, per_language / r["count"])))), F.col("l"))
    chance = F.pmod(F.xxhash64("k", F.length("t"), F.substring("t", 1, 64)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    picked = src.filter(chance < share).select("l", F.col("t").cast("binary").alias("t")).repartition("l")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[str, np.ndarray] = {}
        for whole in batches:
            for b in slices(whole, "t", 8 << 20):
                for lang, text_ in zip(b.column("l").to_pylist(), b.column("t").to_pylist(), strict=True):
                    at = counts.setdefault(lang, np.zeros(1 << BITS, np.int32))
                    at += np.bincount(grams(text_ or b""), minlength=1 << BITS).astype(np.int32)
        for lang, c in counts.items():
            yield pa.RecordBatch.from_pydict({"l": pa.array([lang], pa.string()), "c": pa.array([c.astype("<i4").tobytes()], pa.binary())})

    found = picked.mapInArrow(kernel, "l string, c binary").collect()  # a row of 256 KB a language
    return GramModel.of_counts({r["l"]: np.frombuffer(bytes(r["c"]), "<i4").astype(np.int64) for r in found} | {r["l"]: np.zeros(1 << BITS, np.int64) for r in sizes if r["l"] not in {x["l"] for x in found}})


def _hints(said: list[str | None], languages: list[str], trust: float) -> np.ndarray:
    """log P(said | l) for each row and language; nothing said, or a language that is no class, is no evidence."""
    at = {x: i for i, x in enumerate(languages)}
    where = np.array([at.get(x, -1) for x in said], np.int64)
    out = np.zeros((len(said), len(languages)))
    told = np.flatnonzero(where >= 0)
    out[told] = math.log((1 - trust) / max(1, len(languages) - 1))
    out[told, where[told]] = math.log(trust)
    return out


def with_evidence(rows: DataFrame, model: GramModel) -> DataFrame:
    """``rows`` (__row, __host, __said, __suffix, __t) with ``__logs``, all evidence of a row but its host's, and without ``__t`` and ``__suffix``.

    ``__text_lang`` is the language of the text alone (null without one); ``__like_text`` is false where that explains
    the text no better than noise, grams all being equally likely.
    """
    spark = rows.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model.dumps())
    names = [c for c in rows.columns if c not in ("__t", "__suffix")]
    out = T.StructType([rows.schema[c] for c in names]).add("__logs", T.ArrayType(T.FloatType())).add("__text_lang", T.StringType()).add("__like_text", T.BooleanType())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = GramModel.loads(shared.value)
        size = len(m.languages)
        for whole in batches:
            for b in slices(whole, "__t", 4 << 20):
                n, mean = np.zeros(b.num_rows, np.int64), np.zeros((b.num_rows, size))
                for k, t in enumerate(b.column("__t")):
                    n[k], mean[k] = m.mean(t.as_py())
                logs = mean * np.minimum(n, TEXT_GRAMS)[:, None]
                logs += _hints(b.column("__said").to_pylist(), m.languages, TRUST) + _hints(b.column("__suffix").to_pylist(), m.languages, SUFFIX_TRUST)
                best = mean.argmax(axis=1)
                like = (n == 0) | (mean.max(axis=1) > -BITS * math.log(2))
                flat = pa.ListArray.from_arrays(pa.array(np.arange(b.num_rows + 1) * size, pa.int32()), pa.array(logs.astype(np.float32).ravel(), pa.float32()))
                by_text = pa.array([m.languages[i] if k else None for i, k in zip(best.tolist(), n.tolist(), strict=True)], pa.string())
                yield pa.RecordBatch.from_arrays([*(b.column(x) for x in names), flat, by_text, pa.array(like)], [*names, "__logs", "__text_lang", "__like_text"])

    return rows.mapInArrow(kernel, out)


def _softmax(logs: Column) -> Column:
    top = F.array_max(logs)
    e = F.transform(logs, lambda x: F.exp(x - top))
    return F.transform(e, lambda x: x / F.aggregate(e, F.lit(0.0), lambda a, y: a + y))


def host_parts(host: Column) -> tuple[Column, Column]:
    """Registered domain (last two labels) and suffix (last label; empty without a dot)."""
    h = F.coalesce(host, F.lit(""))
    return F.substring_index(h, ".", -2), F.when(h.contains("."), F.substring_index(h, ".", -1)).otherwise(F.lit(""))


def host_sums(scored: DataFrame, size: int) -> DataFrame:
    """(__host, __n, c0, c1, ..): rows of each host and the sums of their posteriors, summed by Arrow batch before the shuffle."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            logs = b.column("__logs").flatten().to_numpy(zero_copy_only=False).reshape(-1, size).astype(np.float64)
            soft = np.exp(logs - logs.max(axis=1, keepdims=True))
            soft /= soft.sum(axis=1, keepdims=True)
            coded = b.column("__host").dictionary_encode("encode")
            at = coded.indices.to_numpy(zero_copy_only=False)
            sums = np.stack([np.bincount(at, soft[:, i], len(coded.dictionary)) for i in range(size)], axis=1)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(len(sums) + 1) * size, pa.int32()), pa.array(sums.ravel()))
            yield pa.RecordBatch.from_arrays([coded.dictionary, pa.array(np.bincount(at, minlength=len(sums)), pa.int64()), flat], ["__host", "__n", "c"])

    part = scored.select("__host", "__logs").mapInArrow(kernel, "__host string, __n long, c array<double>")
    return part.groupBy("__host").agg(F.sum("__n").alias("__n"), *(F.sum(F.col("c")[i]).alias(f"c{i}") for i in range(size)))


def host_priors(sums: DataFrame, size: int, strength: float = STRENGTH) -> DataFrame:
    """(__host, __n, __prior): log prior of each language on each host, from :func:`host_sums`."""
    domain, suffix = host_parts(F.col("__host"))
    h = sums.withColumns({"__d": domain, "__x": suffix})
    c = F.array(*(F.col(f"c{i}") for i in range(size)))

    def level(by: list[str], name: str) -> DataFrame:
        return h.groupBy(*by).agg(F.array(*(F.sum(f"c{i}") for i in range(size))).alias(name))

    def smooth(count: Column, parent: Column) -> Column:
        n = F.aggregate(count, F.lit(0.0), lambda a, x: a + x)
        return F.zip_with(count, parent, lambda x, p: (x + strength * p) / (n + strength))

    every = h.groupBy(F.lit(1).alias("__one")).agg(F.array(*(F.sum(f"c{i}") for i in range(size))).alias("ca"))
    j = h.select("__host", "__n", "__d", "__x", c.alias("ch"), F.lit(1).alias("__one")).join(level(["__x"], "cx"), "__x").join(level(["__d"], "cd"), "__d").join(every, "__one")
    flat = F.array_repeat(F.lit(1.0 / max(1, size)), size)
    for own, parent, name in (("ca", flat, "pa"), ("cx", F.col("pa"), "px"), ("cd", F.col("px"), "pd"), ("ch", F.col("pd"), "ph")):
        j = j.withColumn(name, smooth(F.col(own), parent))
    return j.select("__host", "__n", F.transform("ph", lambda p: F.log(p)).alias("__prior"))


def fuse(rows: DataFrame, model: GramModel, tag: str = "query") -> DataFrame:
    """``__row`` and ``__host`` of ``rows`` (see :func:`with_evidence`) with ``__lang``, ``__probability``, ``__text_lang`` and ``__kept``.

    A text unlike every class, declared in a language that is none (too few rows declare it), keeps that language with
    probability ``TRUST``. Without any class ``__lang`` is null, its probability 0, and every row is kept.
    """
    names = model.languages
    size = len(names)
    if not size:
        return rows.select("__row", "__host", F.lit(None).cast("string").alias("__lang"), F.lit(0.0).alias("__probability"), F.lit(None).cast("string").alias("__text_lang"), F.lit(True).alias("__kept"))
    stored = materialise(with_evidence(rows, model), tag)
    priors = materialise(host_priors(host_sums(stored, size), size), tag)
    many = F.col("__n") > (priors.agg(F.sum("__n")).first()[0] or 0) / HOT
    hot = F.broadcast(priors.filter(many).select(F.col("__host").alias("__h"), "__prior"))
    rest = priors.filter(~many).select(F.col("__host").alias("__h"), "__prior")
    same = F.col("__host").eqNullSafe(F.col("__h"))
    j = stored.join(hot, same).unionByName(stored.join(hot.select("__h"), same, "left_anti").join(rest, same))
    j = j.withColumn("__sum", F.zip_with("__logs", "__prior", lambda x, y: x + y)).withColumn("__top", F.array_max("__sum"))
    chance = 1 / F.aggregate("__sum", F.lit(0.0), lambda a, x: a + F.exp(x - F.col("__top")))
    stays = ~F.col("__like_text") & F.coalesce(~F.col("__said").isin(names), F.lit(False))
    best = F.get(F.array(*map(F.lit, names)), F.array_position("__sum", F.col("__top")).cast("int") - 1)
    j = j.select("__row", "__host", F.when(stays, F.col("__said")).otherwise(best).alias("__lang"), F.when(stays, F.lit(TRUST)).otherwise(chance).alias("__probability"), "__text_lang", (stays | F.col("__like_text")).alias("__like"))
    return j.withColumn("__kept", F.col("__like") & (F.col("__probability") >= MIN_PROBABILITY)).drop("__like")


def evidence(row: Column, host: Column, declared: Column, suffix_language: Column, text: Column) -> list[Column]:
    """The columns that :func:`with_evidence` takes."""
    return [row.alias("__row"), host.cast("string").alias("__host"), primary(declared).alias("__said"), suffix_language.alias("__suffix"), F.coalesce(text, F.lit("")).cast("binary").alias("__t")]


def language_report(docs: DataFrame, tag: str = "query") -> DataFrame:
    """doc_id, lang (decided), declared, text_lang, probability and kept of every row.

    Null and empty texts are decided by their other evidence; a null source is a host of its own; unknown declared
    languages are no evidence; repeated rows are decided alike; an empty table gives an empty result; other columns are
    not read.
    """
    model = train_language_model(docs)
    src = docs.select(*evidence(F.struct("doc_id", "lang"), F.col("source"), F.col("lang"), _path_hint(F.col("source")), F.col("text")))
    f = fuse(src, model, tag)
    return f.select("__row.doc_id", F.col("__lang").alias("lang"), F.col("__row.lang").alias("declared"), F.col("__text_lang").alias("text_lang"), F.round("__probability", 6).alias("probability"), F.col("__kept").alias("kept"))


def _path_hint(address: Column) -> Column:
    """Language that the country suffix of a host name hints at."""
    return F.try_element_at(F.create_map(*(F.lit(x) for pair in SUFFIX_LANGUAGE.items() for x in pair)), F.lower(host_parts(address)[1]))


def language_filter(docs: DataFrame, tag: str = "query") -> DataFrame:
    """Rows with a sure language, with the columns of ``docs``; ``lang`` becomes the decided one.

    Nulls, repeated rows and empty tables as in :func:`language_report`. Other columns may have any name and pass through.
    """
    model = train_language_model(docs)
    src = docs.select(*evidence(F.struct(*(F.col(f"`{c}`") for c in docs.columns)), F.col("source"), F.col("lang"), _path_hint(F.col("source")), F.col("text")))
    f = fuse(src, model, tag).filter("__kept")
    return f.select(*((F.coalesce("__lang", "__row.lang") if c == "lang" else F.col(f"__row.`{c}`")).alias(c) for c in docs.columns))


def page_languages(pages: DataFrame, model: GramModel, tag: str = "query") -> DataFrame:
    """page_id, host, lang, probability and kept of web pages: visible text, html lang, country suffix or language in the path.

    Null and empty html have no text; a null URL is the host ""; repeated rows are decided alike.
    """
    html = F.coalesce("html", F.lit(""))
    text = F.regexp_replace(F.regexp_replace(html, "(?is)<(script|style)\\b.*?</\\1\\s*>|<!--.*?-->", " "), "<[^>]*>|&[#A-Za-z0-9]+;", " ")
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), "^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]*)", 1))
    path = F.regexp_extract(F.coalesce("url", F.lit("")), "^[^:]*://[^/]*/([a-z]{2})(?:/|$)", 1)
    declared = F.regexp_extract(html, "(?is)<html\\b[^>]*\\blang\\s*=\\s*[\"']?([A-Za-z-]+)", 1)
    src = pages.select(*evidence(F.struct("page_id"), host, declared, F.coalesce(F.when(path != "", path), _path_hint(host)), text))
    f = fuse(src, model, tag)
    return f.select("__row.page_id", F.col("__host").alias("host"), F.col("__lang").alias("lang"), F.round("__probability", 6).alias("probability"), F.col("__kept").alias("kept"))
