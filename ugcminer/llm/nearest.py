"""Nearest neighbours by largest inner product: an exact block matrix join on int8 tiles.

Vectors of one dimension are put into blocks. A block holds its ids, the original components, int8 codes (a scale for
each vector, its largest component over 127) and, for each vector, the norm of its code's error. A tile is a block of
queries against a block of candidates. The product of the codes differs from the inner product by at most
|e_q| |c'| + |q| |e_c| (e: error, c': decoded candidate), so every candidate has a lower and an upper bound. A query's
threshold is its k-th largest lower bound so far; candidates whose upper bound reaches it are multiplied again in double
precision and go to the query's heap. Heaps of the same query are merged at the end. The originals travel with the codes, in
their own type: where many vectors are equal, so are their bounds, and survivors can only be told apart in the tile.

Tiles are dealt to a grid of tasks by an equi-join on the stripe number: each task sees a bounded share of the queries,
and memory does not depend on the number of candidates. Nothing is broadcast. The result is exact at any size.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.plans.runtime import ship

K = 20
QUERY_BLOCK, ROW_BLOCK = 512, 4096
SLACK = 1e-9  # relative; above the rounding errors of the bounds themselves


def quantise(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """int8 codes, scales and error norms of rows."""
    top = np.abs(x).max(axis=1)
    scale = np.where(top / 127 > 0, top / 127, 1.0)
    units = x / scale[:, None]
    code = np.clip(np.rint(units), -127, 127).astype(np.int8)
    return code, scale, scale * np.sqrt(((units - code) ** 2).sum(axis=1))  # squares of units don't overflow


def norms(x: np.ndarray) -> np.ndarray:
    top = np.abs(x).max(axis=1, initial=0)
    return top * np.sqrt(((x / np.where(top > 0, top, 1.0)[:, None]) ** 2).sum(axis=1))


def usable(vector: str) -> Column:
    """Not null, not empty, not all zero, every component finite."""
    v = F.col(vector)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return v.isNotNull() & (F.size(v) > 0) & ~F.coalesce(bad, F.lit(True)) & F.coalesce(F.exists(v, lambda x: x != 0), F.lit(False))


def stored_type(rows: DataFrame) -> str:
    return "<f4" if isinstance(rows.schema["v"].dataType.elementType, T.FloatType) else "<f8"


def blocks(rows: DataFrame, size: int) -> DataFrame:
    """dim, ids, data (in the type of ``v``), code, scale, error: vectors of one partition and dimension, ``size`` to a block."""
    kind = stored_type(rows)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, tuple[list[np.ndarray], list[np.ndarray]]] = {}

        def out(dim: int, ids: np.ndarray, x: np.ndarray) -> pa.RecordBatch:
            code, scale, error = quantise(x)
            parts = {"ids": ids.astype("<i8"), "data": x.astype(kind), "code": code, "scale": scale.astype("<f8"), "error": error.astype("<f8")}
            return pa.RecordBatch.from_pydict({"dim": pa.array([dim], pa.int32())} | {n: pa.array([v.tobytes()], pa.binary()) for n, v in parts.items()})

        for b in batches:
            v = b.column("v")
            n = v.value_lengths().to_numpy(zero_copy_only=False)
            ids = b.column("id").to_numpy(zero_copy_only=False)
            start = np.cumsum(n) - n
            flat = v.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
            for dim in np.unique(n).tolist():
                at = np.flatnonzero(n == dim)
                x = flat[start[at][:, None] + np.arange(dim)]
                i, h = held.setdefault(dim, ([], []))
                i.append(ids[at])
                h.append(x)
                if sum(map(len, i)) >= size:
                    i, x = np.concatenate(i), np.concatenate(h)
                    full = len(i) - len(i) % size
                    for k in range(0, full, size):
                        yield out(dim, i[k : k + size], x[k : k + size])
                    held[dim] = ([i[full:]], [x[full:]])
        for dim, (i, h) in held.items():
            i, x = np.concatenate(i), np.concatenate(h)
            if len(i):
                yield out(dim, i, x)

    return rows.mapInArrow(kernel, "dim int, ids binary, data binary, code binary, scale binary, error binary")


class Block:
    def __init__(self, row: dict, side: str, kind: str):
        read = lambda n, t: np.frombuffer(row[f"{side}_{n}"], t)
        self.ids, self.scale, self.error = read("ids", "<i8"), read("scale", "<f8"), read("error", "<f8")
        self.data = read("data", kind).reshape(len(self.ids), -1).astype(np.float64)
        self.code = read("code", np.int8).reshape(len(self.ids), -1)


class Heaps:
    """The k best candidates of each query of a block: (score, -id), smallest first."""

    def __init__(self, queries: Block, k: int):
        self.q, self.k = queries, k
        self.heaps: list[list[tuple[float, int]]] = [[] for _ in queries.ids]
        self.codes = queries.code.astype(np.float32)
        self.norm = norms(queries.data)

    def add(self, c: Block) -> None:
        """A tile: bounds from the codes (sums of products of codes stay exact in float32 up to 1,040 dimensions)."""
        exact = np.float32 if self.codes.shape[1] <= 1040 else np.float64
        with np.errstate(over="ignore", invalid="ignore"):
            near = (self.codes.astype(exact) @ c.code.astype(exact).T).astype(np.float64) * (self.q.scale[:, None] * c.scale)
            decoded = c.scale * np.sqrt((c.code.astype(np.float64) ** 2).sum(axis=1))
            width = self.q.error[:, None] * decoded + self.norm[:, None] * c.error
            width += SLACK * (np.abs(near) + width)
            bounded = np.isfinite(near) & np.isfinite(width)  # beyond the range of doubles nothing is left out
            other = self.q.ids[:, None] != c.ids
            lower = np.where(other & bounded, near - width, -np.inf)
            lower = lower[:, np.unique(c.ids, return_index=True)[1]]  # rows of one id are one candidate
            n = lower.shape[1]
            floor = np.partition(lower, n - self.k, axis=1)[:, n - self.k] if n >= self.k else np.full(len(lower), -np.inf)
            floor = np.maximum(floor, [h[0][0] if len(h) == self.k else -np.inf for h in self.heaps])
            row, col = np.nonzero(((near + width >= floor[:, None]) | ~bounded) & other)
            score = np.einsum("ij,ij->i", self.q.data[row], c.data[col])
        score[np.isnan(score)] = -np.inf
        keep = score >= np.where(np.isfinite(floor), floor - SLACK * np.abs(floor), floor)[row]
        for r, s, i in zip(row[keep].tolist(), score[keep].tolist(), c.ids[col[keep]].tolist(), strict=True):
            h = self.heaps[r]
            if len(h) == self.k and (s, -i) <= h[0]:
                continue
            old = next((x for x in h if x[1] == -i), None)
            if old is not None:
                if s > old[0]:
                    h[h.index(old)] = (s, -i)
                    heapq.heapify(h)
            elif len(h) < self.k:
                heapq.heappush(h, (s, -i))
            else:
                heapq.heapreplace(h, (s, -i))

    def rows(self) -> pa.RecordBatch:
        flat = [(q, -i, s) for q, h in zip(self.q.ids.tolist(), self.heaps, strict=True) for s, i in h]
        q, i, s = zip(*flat, strict=True) if flat else ((), (), ())
        return pa.RecordBatch.from_pydict({"query_id": pa.array(q, pa.int64()), "vec_id": pa.array(i, pa.int64()), "score": pa.array(s, pa.float64())})


def block_join(queries: DataFrame, rows: DataFrame, k: int = K, query_block: int = QUERY_BLOCK, row_block: int = ROW_BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score: for each of ``queries`` (id, v) its k best of ``rows`` (id, v) with another id.

    The grid has about the square root of the number of blocks of either side as its stripes. Equal scores are ordered
    by id. Null ids take no part; rows of one id are one query and one candidate, of which the best score counts; vectors
    only meet those of their own dimension; an empty side gives an empty result. Products beyond the range of doubles are
    infinite, and sums that are no number come last, as minus infinity.
    """
    ship(rows.sparkSession)
    names = ("ids", "data", "code", "scale", "error")
    side = lambda df, s: df.select("dim", "high", "wide", *(F.col(n).alias(f"{s}_{n}") for n in names))
    stripes = lambda df, size: max(1, math.ceil(2 * math.sqrt(df.count() / size)))
    high, wide = stripes(queries, query_block), stripes(rows, row_block)
    number = lambda n: F.pmod(F.xxhash64("ids"), F.lit(n)).cast("int")
    q = blocks(queries, query_block).withColumns({"high": number(high), "wide": F.explode(F.sequence(F.lit(0), F.lit(wide - 1)))})
    c = blocks(rows, row_block).withColumns({"high": F.explode(F.sequence(F.lit(0), F.lit(high - 1))), "wide": number(wide)})
    tiles = side(q, "q").join(side(c, "c").hint("merge"), ["dim", "high", "wide"]).drop("dim", "high", "wide")

    q_kind, c_kind = stored_type(queries), stored_type(rows)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, heaps = None, None
        for b in batches:
            for row in (b.slice(j, 1).to_pylist()[0] for j in range(b.num_rows)):
                if row["q_ids"] != now:
                    if heaps is not None:
                        yield heaps.rows()
                    now, heaps = row["q_ids"], Heaps(Block(row, "q", q_kind), k)
                heaps.add(Block(row, "c", c_kind))
        if heaps is not None:
            yield heaps.rows()

    found = tiles.mapInArrow(kernel, "query_id long, vec_id long, score double").groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")


def embedding_neighbours(embeddings: DataFrame, every: int = 20, k: int = K) -> DataFrame:
    """The k nearest other vectors of each row whose vec_id is divisible by ``every``."""
    rows = embeddings.filter(F.col("vec_id").isNotNull() & usable("embedding")).select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("v"))
    return block_join(rows.filter(F.col("id") % every == 0), rows, k)
