"""Pack token ids into fixed-length sequences: first-fit decreasing on a tournament tree, in randomised groups.

Documents are dealt at random into groups of about ``group_docs``. In each group whole sequences are cut off long
documents; what remains of each document goes, longest first, into the first sequence with room, found by descending
a tournament tree of free capacities. The emptiest sequences are then dissolved and cut to fill the gaps of the
others, so a group wastes less than one sequence.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.llm.token_counts import slices
from ugcminer.plans.runtime import ship

SEQUENCE = 2048
GROUP_DOCS = 2048
END_ID = 1
CACHE_ENTRIES = 1_000_000
LONGEST_CACHED = 40
STOPS = (".", ",")
#: Words of Latin letters below U+0100: every library gives them the same lower case and normal form.
_PLAIN = "^[a-zA-ZÀ-ÖØ-öø-ÿ]+[.,]?$"
_WORD = re.compile("[a-zß-öø-ÿ]+")
_worker: dict[str, "IdEncoder"] = {}


class IdEncoder:
    """Ids of whole texts, for tokenizers that never join what white space separates.

    A batch is split and its chunks are numbered by Arrow; only distinct ones are looked up in a bounded cache, or encoded. What has other white space inside a chunk is encoded as it is.
    """

    def __init__(self, tokenizer_path: str, entries: int = CACHE_ENTRIES):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(tokenizer_path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        size = self.tokenizer.get_vocab_size()
        self.dtype = np.dtype("<u2" if size <= 1 << 16 else "<u4")
        self.two_bytes = [np.array([i], self.dtype).tobytes() for i in range(size)]
        self.folds = self._ids(["QÉ"]) == self._ids(["qé"])
        self.entries, self.cache = entries, {"": b""}
        self.tails = [np.frombuffer(x, self.dtype) for x in (b"", *self._ids(list(STOPS)))]

    def _ids(self, chunks: list[str]) -> list[bytes]:
        parts = self.two_bytes
        return [b"".join([parts[i] for i in e.ids]) for e in self.tokenizer.encode_batch_fast(chunks, add_special_tokens=False)]

    def _word_ids(self, words: list[str]) -> list[bytes]:
        """Ids of words that are one pre-token each: encoded many at a time, cut where the word number changes."""
        out = []
        for k in range(0, len(words), 512):
            some = words[k : k + 512]
            e = self.tokenizer.encode(" ".join(some), add_special_tokens=False)
            ids = np.array(e.ids, self.dtype).tobytes()
            ends = np.cumsum(np.bincount(np.array(e.word_ids), minlength=len(some))) * self.dtype.itemsize
            cut = [0, *ends.tolist()]
            if len(cut) != len(some) + 1:
                return out + self._ids(words[k:])
            out += [ids[i:j] for i, j in zip(cut, cut[1:], strict=False)]
        return out

    def lookup(self, chunks: list[str]) -> list[bytes]:
        """Ids of distinct chunks, from the cache or the library."""
        if len(self.cache) > self.entries:
            self.cache = {"": b""}
        cache = self.cache
        found = [*map(cache.get, chunks)]
        new = [k for k, ids in enumerate(found) if ids is None]
        words = [k for k in new if self.folds and _WORD.fullmatch(chunks[k])]
        other = sorted(set(new).difference(words))
        for some, ids in ((words, self._word_ids([chunks[k] for k in words])), (other, self._ids([chunks[k] for k in other]))):
            for k, x in zip(some, ids, strict=True):
                found[k] = x
                if len(chunks[k]) <= LONGEST_CACHED:
                    cache[chunks[k]] = x
        return found

    def encode(self, texts: pa.Array, end_id: int | None = None) -> list[bytes]:
        """Latin words are looked up in lower case and without the stop behind them, whose id is put back."""
        parts = pc.ascii_split_whitespace(texts)
        coded = parts.flatten().dictionary_encode()
        chunks = coded.dictionary
        stop = np.zeros(len(chunks), np.int64)
        if self.folds:
            plain = pc.match_substring_regex(chunks, _PLAIN)
            for k, mark in enumerate(STOPS):
                stop[pc.and_(plain, pc.ends_with(chunks, mark)).to_numpy(zero_copy_only=False)] = k + 1
            chunks = pc.if_else(plain, pc.utf8_lower(pc.utf8_rtrim(chunks, "".join(STOPS))), chunks)
        core = chunks.dictionary_encode()
        ids = self.lookup(core.dictionary.to_pylist())
        which = core.indices.to_numpy(zero_copy_only=False)
        n = _lengths(ids, self.dtype)
        pool, first = np.frombuffer(b"".join(ids), self.dtype), np.cumsum(n) - n
        flat, size, start = _gathered(pool, first[which], n[which], self.tails, stop)
        code = coded.indices.to_numpy(zero_copy_only=False)
        each = size[code]
        until = np.cumsum(each)
        flat = flat[np.repeat(start[code] - until + each, each) + np.arange(until[-1] if len(until) else 0)].tobytes()
        ends = np.r_[0, until][np.cumsum(np.r_[0, pc.fill_null(pc.list_value_length(parts), 0).to_numpy(zero_copy_only=False)])] * self.dtype.itemsize
        end = b"" if end_id is None else np.array([end_id], self.dtype).tobytes()
        cut = ends.tolist()
        return [flat[i:j] + end for i, j in zip(cut, cut[1:], strict=False)]


def _lengths(ids: list[bytes], dtype: np.dtype) -> np.ndarray:
    return np.fromiter(map(len, ids), np.int64, len(ids)) // dtype.itemsize


def _gathered(pool: np.ndarray, first: np.ndarray, n: np.ndarray, tails: list[np.ndarray], stop: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids, length, start) of entries that are each a run of ``pool`` and the tail of their stop."""
    extra = np.array([len(t) for t in tails])[stop]
    size = n + extra
    until = np.cumsum(size)
    start = until - size
    out = np.empty(until[-1] if len(until) else 0, pool.dtype)
    run = np.cumsum(n)
    step = np.arange(run[-1] if len(run) else 0)
    out[np.repeat(start - run + n, n) + step] = pool[np.repeat(first - run + n, n) + step]
    for k, tail in enumerate(tails):
        at = start[stop == k] + n[stop == k]
        for j, x in enumerate(tail):
            out[at + j] = x
    return out, size, start


def worker_encoder(tokenizer_path: str) -> IdEncoder:
    """This worker's encoder; reached by name, so that it outlives a task."""
    if tokenizer_path not in _worker:
        _worker[tokenizer_path] = IdEncoder(tokenizer_path)
    return _worker[tokenizer_path]


class Tournament:
    """Free capacities of bins; each inner node holds the larger of its two children."""

    def __init__(self, bins: int, capacity: int):
        self.leaves = 1 << max(0, bins - 1).bit_length()
        self.tree = [capacity] * (2 * self.leaves)

    def first_fit(self, size: int) -> int:
        """Take ``size`` from the first bin that has it."""
        tree, at = self.tree, 1
        while at < self.leaves:
            at *= 2
            if tree[at] < size:
                at += 1
        bin_ = at - self.leaves
        tree[at] -= size
        while at > 1:
            at //= 2
            tree[at] = max(tree[2 * at], tree[2 * at + 1])
        return bin_


def arrange(lengths: list[int], capacity: int = SEQUENCE) -> list[list[tuple[int, int, int]]]:
    """Sequences as lists of pieces (document, start, length); longer documents first, ties in the given order."""
    whole, rest = [], []
    for d, n in enumerate(lengths):
        cut = n - n % capacity
        whole += [[(d, s, capacity)] for s in range(0, cut, capacity)]
        if n > cut:
            rest.append((d, cut, n - cut))
    rest.sort(key=lambda p: -p[2])
    tree, bins = Tournament(max(1, len(rest)), capacity), {}
    for p in rest:
        bins.setdefault(tree.first_fit(p[2]), []).append(p)
    filled = sorted(bins.values(), key=lambda b: -sum(p[2] for p in b))
    need = -(-sum(p[2] for p in rest) // capacity)
    kept, spare = filled[:need], [p for b in filled[need:] for p in b]
    for b in kept:
        room = capacity - sum(p[2] for p in b)
        while room and spare:
            d, s, n = spare.pop()
            take = min(n, room)
            b.append((d, s, take))
            room -= take
            if n > take:
                spare.append((d, s + take, n - take))
    return whole + kept


def tokenised(docs: DataFrame, tokenizer_path: str, keep: tuple[str, ...], text: str, end_id: int, capacity: int = SEQUENCE, with_ids: bool = False) -> DataFrame:
    """A row a document: ``keep``, ``__at`` (a stable row number), ``__tokens``, ``__crcs`` and ``__tail``.

    Sequences that a document fills by itself are digested here (``__crcs``, of unsigned 32-bit ids), as their ids decide
    nothing later; only the ids behind them, fewer than ``capacity``, travel as bytes. ``__whole`` has the others, if asked for.
    """
    ship(docs.sparkSession)
    src = docs.select(*keep, F.monotonically_increasing_id().alias("__at"), F.coalesce(F.col(text), F.lit("")).alias("__text"))
    out = T.StructType([f for f in src.schema if f.name != "__text"]).add("__tokens", T.LongType()).add("__crcs", T.ArrayType(T.LongType())).add("__tail", T.BinaryType())
    out = out.add("__whole", T.BinaryType()) if with_ids else out

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = worker_encoder(tokenizer_path)
        step = capacity * enc.dtype.itemsize
        for whole in batches:
            for b in slices(whole, "__text", 8 << 20):
                ids = enc.encode(b.column("__text"), end_id)
                cuts = [len(x) - len(x) % step for x in ids]
                crcs = [[zlib.crc32(np.frombuffer(x[i : i + step], enc.dtype).astype("<u4").tobytes()) for i in range(0, cut, step)] for x, cut in zip(ids, cuts, strict=True)]
                cols = {n: b.column(n) for n in b.schema.names if n != "__text"}
                cols |= {"__tokens": pa.array(_lengths(ids, enc.dtype)), "__crcs": pa.array(crcs, pa.list_(pa.int64()))}
                cols["__tail"] = pa.array([x[cut:] for x, cut in zip(ids, cuts, strict=True)], pa.binary())
                if with_ids:
                    cols["__whole"] = pa.array([x[:cut] for x, cut in zip(ids, cuts, strict=True)], pa.binary())
                yield pa.RecordBatch.from_pydict(cols)

    return src.mapInArrow(kernel, out)


def pack(docs: DataFrame, tokenizer_path: str, keep: tuple[str, ...] = ("doc_id",), text: str = "text", end_id: int = END_ID, capacity: int = SEQUENCE, group_docs: int = GROUP_DOCS, rows: int | None = None, with_ids: bool = False) -> DataFrame:
    """Pieces of all documents: ``keep``, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids, if asked for).

    Null and empty texts hold only the end id; repeated rows are packed each by itself; an empty table gives no pieces;
    columns beside ``keep`` and ``text`` are not read. ``rows`` saves counting ``docs``. A group holds fewer than
    ``capacity`` ids a document and eight bytes for each sequence that a document fills, however long its texts are; with
    ``with_ids`` it holds all ids, so for long texts take a smaller ``group_docs``.
    """
    wide = 2 if _vocabulary(tokenizer_path) <= 1 << 16 else 4
    groups = max(1, round((docs.count() if rows is None else rows) / group_docs))
    src = tokenised(docs, tokenizer_path, keep, text, end_id, capacity, with_ids).withColumn("__group", F.pmod(F.xxhash64("__at"), F.lit(groups)))
    fields = [*docs.select(*keep).schema, *(T.StructField(n, T.LongType()) for n in ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"))]
    out = T.StructType(fields + [T.StructField("ids", T.BinaryType())] * with_ids)

    def kernel(table: pa.Table) -> pa.Table:
        t = table.sort_by("__at")
        tokens, crcs, tails = (t.column(n).to_pylist() for n in ("__tokens", "__crcs", "__tail"))
        wholes = t.column("__whole").to_pylist() if with_ids else None
        first = t.column("__group")[0].as_py() << 24
        rows_, found, cut = [], [], []
        for k, seq in enumerate(arrange(tokens, capacity)):
            offset = 0
            for d, s, n in seq:
                at = s - len(crcs[d]) * capacity
                behind = at >= 0
                source, at = (tails[d], at) if behind else (wholes[d] if with_ids else b"", s)
                piece = np.frombuffer(source[at * wide : (at + n) * wide], f"<u{wide}").astype("<u4").tobytes()
                rows_.append(d)
                found.append((s, n, zlib.crc32(piece) if behind else crcs[d][s // capacity], tokens[d], first + k, offset))
                if with_ids:
                    cut.append(piece)
                offset += n
        cols = {n: t.column(n).take(pa.array(rows_, pa.int64())) for n in keep}
        cols |= dict(zip(("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"), (pa.array(x, pa.int64()) for x in zip(*found, strict=True)), strict=True))
        return pa.table(cols | ({"ids": pa.array(cut, pa.binary())} if with_ids else {}))

    return src.groupBy("__group").applyInArrow(kernel, out)


def _vocabulary(tokenizer_path: str) -> int:
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path).get_vocab_size()
