"""Token counts by a two-tier map-side lookup; no pre-token is ever shuffled.

A text is cut where a space is followed by a non-space. With a byte-level vocabulary whose pre-tokens are
``[space]letters``, ``[space]digits``, ``[space]symbols`` or white space, every such cut is also a pre-token
border, so the counts of the parts add up to the count of the text.

Tier 1 is a broadcast table with the lengths of the frequent pre-tokens: those that the vocabulary itself holds
as entries (its size bounds the table). Tier 2 is a bounded cache in each Python worker; what is in neither is
encoded by the tokenizer library, in one batch per Arrow batch.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ugcminer.plans.runtime import ship

CACHE_ENTRIES = 1_200_000
LONGEST_CACHED = 48
_BORDER = re.compile(r"(?= \S)")
_worker: dict[str, "PieceCounter"] = {}


def byte_alphabet() -> dict[str, int]:
    """The printable stand-ins that byte-level vocabularies use for the 256 byte values."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def frequent_lengths(tokenizer_path: str) -> dict[str, int]:
    """Piece -> number of tokens, for each vocabulary entry that is a piece by itself (at most the vocabulary)."""
    from tokenizers import Tokenizer

    t, back = Tokenizer.from_file(tokenizer_path), byte_alphabet()
    entries = []
    for entry in t.get_vocab(with_added_tokens=False):
        try:
            entries.append(bytes(back[c] for c in entry).decode())
        except (KeyError, UnicodeDecodeError):
            continue
    entries = sorted(x for x in entries if len(x) > 1 and x[0] == " " and not re.search(r"\s", x[1:]))
    return dict(zip(entries, map(len, t.encode_batch_fast(entries, add_special_tokens=False)), strict=True))


class PieceCounter:
    """Counts tokens of texts with the broadcast table and this worker's cache."""

    def __init__(self, tokenizer_path: str, table: dict[str, int], entries: int = CACHE_ENTRIES):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(tokenizer_path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.table, self.entries = table, entries
        self.cache = dict(table)
        self.stop = len(self.tokenizer.encode(".", add_special_tokens=False))
        if self.stop != len(self.tokenizer.encode(",", add_special_tokens=False)):
            raise ValueError("full stop and comma must have equally many tokens")

    def lengths(self, pieces: list[str]) -> np.ndarray:
        """Tokens of distinct pieces, from the table, the cache or the library."""
        if len(self.cache) > self.entries:
            self.cache = dict(self.table)
        cache = self.cache
        found = [*map(cache.get, pieces)]
        new = [k for k, n in enumerate(found) if n is None]
        for k, n in zip(new, map(len, self.tokenizer.encode_batch_fast([pieces[k] for k in new], add_special_tokens=False)), strict=True):
            found[k] = n
            if len(pieces[k]) <= LONGEST_CACHED:
                cache[pieces[k]] = n
        return np.array(found, np.int64)

    def _spaced(self, chunks: pa.Array) -> np.ndarray:
        """Tokens of distinct chunks with the space before them; a stop behind letters is a piece of its own."""
        stopped = pc.match_substring_regex(chunks, "^[a-zA-ZÀ-ÖØ-öø-ÿ]+[.,]$")
        core = pc.if_else(stopped, pc.utf8_rtrim(chunks, ".,"), chunks).dictionary_encode()
        n = self.lengths([" " + x for x in core.dictionary.to_pylist()])[core.indices.to_numpy(zero_copy_only=False)]
        return n + self.stop * stopped.to_numpy(zero_copy_only=False)

    def counts(self, texts: pa.Array) -> np.ndarray:
        """Tokens of each text; nulls and empty texts have none.

        Arrow cuts at spaces and numbers the parts, so only distinct ones are looked up. Texts with several spaces in a
        row, or with white space of another kind behind one, are cut by a pattern; those with a special string, which
        changes how the space beside it is cut, are encoded whole.
        """
        texts = pc.fill_null(texts, "")
        out = np.zeros(len(texts), np.int64)
        odd = pc.match_substring_regex(texts, " (?:[ \\t-\\r\\x1c-\\x1f\\x{85}\\x{a0}\\x{1680}\\x{2000}-\\x{200a}\\x{2028}\\x{2029}\\x{202f}\\x{205f}\\x{3000}]|$)").to_numpy(zero_copy_only=False)
        special = np.zeros(len(texts), bool)
        for mark in self.special:
            special |= pc.match_substring(texts, mark).to_numpy(zero_copy_only=False)
        for k in np.flatnonzero(special):
            out[k] = len(self.tokenizer.encode(texts[k].as_py(), add_special_tokens=False))
        for k in np.flatnonzero(odd & ~special):
            pieces = [x for x in _BORDER.split(texts[k].as_py()) if x]
            out[k] = self.lengths(pieces).sum() if pieces else 0
        plain = np.flatnonzero(~odd & ~special)
        parts = pc.split_pattern(texts.take(pa.array(plain)), " ")
        offsets = parts.offsets.to_numpy(zero_copy_only=False)
        if offsets[-1] > offsets[0]:
            flat = parts.flatten()
            first = offsets[:-1] - offsets[0]
            rest = np.ones(len(flat), bool)
            rest[first] = False
            coded = flat.filter(pa.array(rest)).dictionary_encode()
            n = np.zeros(len(flat), np.int64)
            if len(coded):
                n[rest] = self._spaced(coded.dictionary)[coded.indices.to_numpy(zero_copy_only=False)]
            heads = flat.take(pa.array(first)).dictionary_encode()
            n[first] = self.lengths(heads.dictionary.to_pylist())[heads.indices.to_numpy(zero_copy_only=False)]
            out[plain] = np.add.reduceat(n, first)
        return out


def worker_counter(tokenizer_path: str, table: Broadcast) -> PieceCounter:
    """This worker's counter; reached by name, so that it outlives a task."""
    if tokenizer_path not in _worker:
        _worker[tokenizer_path] = PieceCounter(tokenizer_path, table.value)
    return _worker[tokenizer_path]


def slices(batch: pa.RecordBatch, column: str, limit: int) -> Iterator[pa.RecordBatch]:
    """Parts of a batch whose ``column`` holds about ``limit`` bytes each, so one worker's memory stays bounded."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_pylist()
    start = held = 0
    for i, n in enumerate(sizes):
        if held and held + n > limit:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += n
    if start < len(sizes):
        yield batch.slice(start)


def count_tokens(docs: DataFrame, tokenizer_path: str, text: str = "text", limit: int = 512, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns with ``n_bytes``, ``n_tokens`` and ``over_limit`` (more than ``limit`` tokens) of each whole text.

    Null and empty texts count 0 tokens; repeated rows each give a row; an empty table gives an empty result; only
    ``keep`` and ``text`` are read, so other columns may have any name.
    """
    spark = docs.sparkSession
    ship(spark)
    table = spark.sparkContext.broadcast(frequent_lengths(tokenizer_path))
    src = docs.select(*keep, F.coalesce(F.col(text), F.lit("")).alias("__text"), F.coalesce(F.octet_length(text), F.lit(0)).cast("long").alias("n_bytes"))
    out = src.drop("__text").withColumns({"n_tokens": F.lit(0).cast("long"), "over_limit": F.lit(False)}).schema

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = worker_counter(tokenizer_path, table)
        for whole in batches:
            for b in slices(whole, "__text", 8 << 20):
                n = pa.array(counter.counts(b.column("__text")), pa.int64())
                cols = {name: b.column(name) for name in b.schema.names if name != "__text"}
                yield pa.RecordBatch.from_pydict(cols | {"n_tokens": n, "over_limit": pc.greater(n, limit)})

    return src.mapInArrow(kernel, out)
