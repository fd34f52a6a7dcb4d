"""SimHash fingerprints, their links by BK-trees, and the groups that the links form.

Fingerprints: the majority of each bit over the XXH64 values of all word shingles of a whole text.

Links: equal fingerprints are first folded into one. With radius r, 64 bits in B blocks and any B - r of them as a key,
two fingerprints within r bits share at least one of the keys. Each key's bucket is a shard with a BK-tree of its own,
whose children hang at the integer Hamming distance to their parent; a search follows only edges within the radius of
its distance. B grows with the number of fingerprints, so buckets stay small; a bucket over ``SHARD`` fingerprints (a
large group of near copies) is dealt into shards, and each pair of shards is searched by a task of its own. A shard
returns a spanning star of each group it finds: at most a link for each fingerprint, which loses no connection.
The trees go to where their fingerprints are instead of being broadcast, as all trees together grow with the data.

The deduplicating stage asks for near copies in the sense of shingle sets, which three bits are too strict for. There,
equal sets are folded into one, fingerprints are routed by bands of minima of the shingle set, the BK-trees search a wider
radius, and the minima of what they find select candidates. The groups that candidates form are then read again, and the
exact similarity of their shingle sets decides.

Groups: alternating large-star and small-star rounds over the links, each round written to the shared folder.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import combinations, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ugcminer.llm.token_counts import slices
from ugcminer.plans.runtime import materialise, ship

SHINGLE, SEED, RADIUS = 3, 42, 3
SHARD = 4096
WIDE_SHINGLE, SIMILARITY = 5, 0.8
#: SimHash bits that texts of similarity 0.8 may differ in: 10 are expected, with a deviation of 3.
WIDE_RADIUS = 20
#: Candidates need this similarity by their minima: more than five standard errors below 0.8.
LOOSE = 0.6
#: Texts of one group that are compared in one task; a larger group is dealt into all pairs of its parts.
EXACT_SHARD = 1024
MINIMA, BANDS = 128, 8
_FACTORS = (np.random.default_rng(11).integers(1, 1 << 32, MINIMA, dtype=np.uint64) | np.uint64(1)).astype(np.uint32)
FRONTIER = 2_000_000
_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """Signed 64-bit SimHash of a UTF-8 text; 0 without words."""
    import xxhash

    words = text.translate(_LOWER).split()
    if not words:
        return 0
    parts = list(map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))) or [b" ".join(words)]
    h = np.fromiter(map(xxhash.xxh64_intdigest, parts, repeat(SEED)), np.uint64, len(parts))
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), 1 << 14):
        part = h[k : k + (1 << 14)]
        ones += np.unpackbits(part.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<i8")[0])


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = SHINGLE, drop_text: bool = False) -> DataFrame:
    """``docs`` with ``__fp``; null texts count as empty."""
    ship(docs.sparkSession)
    src = docs.withColumn("__t", F.coalesce(F.col(text), F.lit("")).cast("binary"))
    src = src.drop(text) if drop_text else src
    out = T.StructType([f for f in src.schema if f.name != "__t"]).add("__fp", T.LongType())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for b in slices(whole, "__t", 8 << 20):
                fp = pa.array([fingerprint(x, shingle) for x in b.column("__t").to_pylist()], pa.int64())
                yield pa.RecordBatch.from_arrays([b.column(n) for n in b.schema.names if n != "__t"] + [fp], [n for n in b.schema.names if n != "__t"] + ["__fp"])

    return src.mapInArrow(kernel, out)


class Forest:
    """BK-trees over distinct fingerprints, one for each group, built level by level; a child comes after its parent."""

    def __init__(self, group: np.ndarray, fp: np.ndarray):
        self.fp, n = fp, len(fp)
        first = np.flatnonzero(np.r_[True, group[1:] != group[:-1]]) if n else np.zeros(0, np.int64)
        self.root = np.repeat(first, np.diff(np.r_[first, n]))
        left = np.flatnonzero(self.root != np.arange(n))
        at, edges, nodes = self.root[left], [], []
        while len(left):
            slot = at * 65 + np.bitwise_count(fp[left] ^ fp[at])
            key, head, which = np.unique(slot, return_index=True, return_inverse=True)
            edges.append(key)
            nodes.append(left[head])
            child = left[head][which]
            stay = child != left
            left, at = left[stay], child[stay]
        edges, nodes = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (edges, nodes))
        order = np.argsort(edges, kind="stable")
        self.edge, self.node = edges[order], nodes[order]

    def links(self, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (later, earlier) of one tree within ``radius``, in parts."""
        q = np.arange(len(self.fp))
        todo = [(q[k : k + FRONTIER], self.root[k : k + FRONTIER]) for k in range(0, len(q), FRONTIER)]
        while todo:
            q, at = todo.pop()
            if len(q) > FRONTIER:
                todo += [(q[:FRONTIER], at[:FRONTIER]), (q[FRONTIER:], at[FRONTIER:])]
                continue
            d = np.bitwise_count(self.fp[q] ^ self.fp[at]).astype(np.int64)
            hit = (d <= radius) & (at != q)
            if hit.any():
                yield q[hit], at[hit]
            lo = np.searchsorted(self.edge, at * 65 + np.maximum(d - radius, 0))
            hi = np.searchsorted(self.edge, at * 65 + np.minimum(d + radius, 64), "right")
            n = hi - lo
            if n.sum():
                more = np.repeat(q, n)
                child = self.node[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]
                ok = child <= more
                todo.append((more[ok], child[ok]))


def spanning(n: int, links: Iterator[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """The smallest index connected to each of ``n`` items."""
    up = np.arange(n)
    for a, b in links:
        while True:
            a, b = up[a], up[b]
            apart = a != b
            if not apart.any():
                break
            a, b = a[apart], b[apart]
            np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
            while not np.array_equal(up, nxt := up[up]):
                up = nxt
    return up


def masks(fingerprints_: int, radius: int = RADIUS) -> list[int]:
    """Key masks; with more fingerprints the keys get longer, and more."""
    extra = 0
    while extra < 2 and fingerprints_ > 1 << (20 + 9 * extra):
        extra += 1
    blocks = radius + 1 + extra
    at = [64 * i // blocks for i in range(blocks + 1)]
    bits = [((1 << (at[i + 1] - at[i])) - 1) << at[i] for i in range(blocks)]
    return [sum(c) for c in combinations(bits, blocks - radius)]


def _dealt(routed: DataFrame, shard: int, columns: list[str]) -> DataFrame:
    """``columns`` of routed rows by ``__shard``, in order. A route with over ``shard`` rows becomes all pairs of its parts."""
    large = routed.groupBy("__route").agg(F.count(F.lit(1)).alias("__n")).filter(F.col("__n") > shard)
    parts = F.ceil(F.col("__n") * 2 / F.lit(shard)).cast("int")
    own = F.pmod(F.xxhash64(columns[0]), parts).cast("int")
    pairs = F.when(F.col("__n").isNull(), F.array(F.lit(0).cast("long"))).otherwise(F.transform(F.sequence(F.lit(0), parts - 1), lambda o: (F.least(own, o) * F.lit(1 << 31) + F.greatest(own, o)).cast("long")))
    dealt = routed.join(large, "__route", "left").select(*columns, "__route", F.explode(pairs).alias("__pair"))
    return dealt.select(F.xxhash64("__route", "__pair").alias("__shard"), *columns).repartition("__shard").sortWithinPartitions("__shard", columns[0])


def near_links(distinct: DataFrame, radius: int = RADIUS, shard: int = SHARD, count: int | None = None) -> DataFrame:
    """Links a > b between fingerprints (column ``__fp``, distinct) that connect all that are within ``radius`` bits."""
    n = distinct.count() if count is None else count
    keys = [m - (1 << 64) if m >> 63 else m for m in masks(n, radius)]
    route = F.explode(F.array(*(F.xxhash64(F.lit(k), F.col("__fp").bitwiseAND(F.lit(m))) for k, m in enumerate(keys))))
    routed = distinct.select("__fp", route.alias("__route"))
    ordered = _dealt(routed, shard, ["__fp"])

    def found(shards: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        fp = fp.view(np.uint64)
        up = spanning(len(fp), Forest(shards, fp).links(radius))
        at = np.flatnonzero(up != np.arange(len(fp)))
        a, b = fp[at].view(np.int64), fp[up[at]].view(np.int64)
        return pa.RecordBatch.from_pydict({"a": np.maximum(a, b), "b": np.minimum(a, b)})

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_s, held_f = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for b in batches:
            held_s = np.r_[held_s, b.column("__shard").to_numpy(zero_copy_only=False)]
            held_f = np.r_[held_f, b.column("__fp").to_numpy(zero_copy_only=False)]
            if len(held_s) >= 200_000 and (cut := int(np.searchsorted(held_s, held_s[-1]))):
                yield found(held_s[:cut], held_f[:cut])
                held_s, held_f = held_s[cut:], held_f[cut:]
        if len(held_s):
            yield found(held_s, held_f)

    return ordered.mapInArrow(kernel, "a long, b long").distinct()


def stars(links: DataFrame, tag: str = "query") -> DataFrame:
    """(node, root) for every linked node but the roots: root is the smallest node connected to it."""
    e, before = materialise(links.select(F.col("a").alias("u"), F.col("b").alias("v")), tag), None
    while True:
        seen = e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
        if seen == before:
            return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = seen
        both = e.select(F.col("u").alias("x"), F.col("v").alias("y")).union(e.select("v", "u"))
        low = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
        large = both.join(low, "x").filter("y > x").select(F.col("y").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").filter("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = materialise(small.union(low.select("u", "m")).distinct(), tag)


def grouped(prints: DataFrame, best: Column, radius: int = RADIUS, tag: str = "query") -> DataFrame:
    """(__fp, __best): for each fingerprint, the least ``best`` over all rows in its group. ``prints`` should be a stored table."""
    folded = materialise(prints.groupBy("__fp").agg(F.min(best).alias("__own")), tag)
    star = stars(near_links(folded.select("__fp"), radius, count=folded.count()), tag)
    root = folded.join(star, folded["__fp"] == star["node"], "left").select("__fp", "__own", F.coalesce("root", "__fp").alias("__root"))
    least = root.groupBy("__root").agg(F.min("__own").alias("__best"))
    return root.join(least, "__root").select("__fp", "__best")


def simhash_report(docs: DataFrame, tag: str = "query") -> DataFrame:
    """doc_id, fingerprint and component_id of every row.

    Null and empty texts have fingerprint 0 and are linked like any other; a null doc_id is never a component's id
    unless all ids of the component are null; repeated rows are one fingerprint; an empty table gives an empty result.
    """
    prints = materialise(fingerprints(docs.select("doc_id", "text"), drop_text=True), tag)
    g = grouped(prints, F.col("doc_id"), tag=tag)
    return prints.join(g, "__fp").select("doc_id", F.lower(F.lpad(F.hex("__fp"), 16, "0")).alias("fingerprint"), F.col("__best").alias("component_id"))


def shingle_set(text: bytes, shingle: int = WIDE_SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles; a text with fewer words is one shingle."""
    import xxhash

    words = text.translate(_LOWER).split()
    parts = set(map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False))) or {b" ".join(words)}
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, parts, repeat(SEED)), np.uint64, len(parts)))


def profile(text: bytes, shingle: int = WIDE_SHINGLE) -> tuple[int, bytes, list[int]]:
    """SimHash of the shingle set, 128 bytes of its minima, and band keys of the first 16 minima."""
    return sketch(shingle_set(text, shingle))


def sketch(h: np.ndarray) -> tuple[int, bytes, list[int]]:
    """:func:`profile` of a shingle set."""
    ones, least = np.zeros(64, np.int64), np.full(MINIMA, 0xFFFFFFFF, np.uint32)
    low = (h ^ h >> np.uint64(32)).astype(np.uint32)
    for k in range(0, len(h), 512):
        ones += np.unpackbits(h[k : k + 512].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        x = low[k : k + 512, None] * _FACTORS
        x ^= x >> np.uint32(15)
        x *= np.uint32(0x2C1B3C6D)
        np.minimum(least, x.min(axis=0), out=least)
    keys = least[: 2 * BANDS].astype(np.uint64)
    keys = (keys[::2] << np.uint64(32) | keys[1::2]).view(np.int64).tolist()
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<i8")[0]), (least >> np.uint32(8)).astype(np.uint8).tobytes(), keys


def profiles(docs: DataFrame, text: str = "text", shingle: int = WIDE_SHINGLE) -> DataFrame:
    """``docs`` with ``__node`` (a hash of the shingle set), ``__fp``, ``__sig`` and ``__keys``; null texts count as empty."""
    ship(docs.sparkSession)
    src = docs.withColumn("__t", F.coalesce(F.col(text), F.lit("")).cast("binary"))
    out = T.StructType([f for f in src.schema if f.name != "__t"]).add("__node", T.LongType()).add("__fp", T.LongType()).add("__sig", T.BinaryType()).add("__keys", T.ArrayType(T.LongType()))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for whole in batches:
            for b in slices(whole, "__t", 8 << 20):
                node, found = [], []
                for t in b.column("__t").to_pylist():
                    h = shingle_set(t, shingle)
                    node.append(int.from_bytes(xxhash.xxh64_digest(h.tobytes()), "big", signed=True))
                    found.append(sketch(h))
                fp, sig, keys = zip(*found, strict=True)
                names = [n for n in b.schema.names if n != "__t"]
                more = [pa.array(node, pa.int64()), pa.array(fp, pa.int64()), pa.array(sig, pa.binary()), pa.array(keys, pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays([*(b.column(n) for n in names), *more], [*names, "__node", "__fp", "__sig", "__keys"])

    return src.mapInArrow(kernel, out)


def similar_links(nodes: DataFrame, similarity: float = LOOSE, radius: int = WIDE_RADIUS, shard: int = SHARD) -> DataFrame:
    """Links a > b between nodes (__node, __fp, __sig, __keys) that connect all that are found similar.

    Nodes that share a band key meet in a shard. Its BK-tree finds those within ``radius`` bits; a pair is linked if the
    share of equal minima, corrected for chance, is at least ``similarity``.
    """
    keys = nodes.select("__node", "__fp", "__sig", F.posexplode("__keys").alias("__band", "__key"))
    routed = keys.select("__node", "__fp", "__sig", F.xxhash64("__band", "__key").alias("__route"))
    ordered = _dealt(routed, shard, ["__node", "__fp", "__sig"])
    least = math.ceil(MINIMA * (similarity * 255 / 256 + 1 / 256) - 1e-9)

    def found(shards: np.ndarray, node: np.ndarray, fp: np.ndarray, sig: np.ndarray) -> pa.RecordBatch:
        def same() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for q, at in Forest(shards, fp.view(np.uint64)).links(radius):
                for k in range(0, len(q), 1 << 17):
                    i, j = q[k : k + (1 << 17)], at[k : k + (1 << 17)]
                    near = (sig[i] == sig[j]).sum(axis=1) >= least
                    yield i[near], j[near]

        up = spanning(len(fp), same())
        at = np.flatnonzero(up != np.arange(len(fp)))
        a, b = node[at], node[up[at]]
        return pa.RecordBatch.from_pydict({"a": np.maximum(a, b), "b": np.minimum(a, b)})

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for b in batches:
            new = [b.column(n).to_numpy(zero_copy_only=False) for n in ("__shard", "__node", "__fp")]
            new.append(np.frombuffer(b"".join(b.column("__sig").to_pylist()), np.uint8).reshape(-1, MINIMA))
            held = [np.concatenate(x) for x in zip(held, new, strict=True)] if held else new
            if len(held[0]) >= 100_000 and (cut := int(np.searchsorted(held[0], held[0][-1]))):
                yield found(*(x[:cut] for x in held))
                held = [x[cut:] for x in held]
        if held and len(held[0]):
            yield found(*held)

    return ordered.mapInArrow(kernel, "a long, b long").distinct()


def exact_pairs(sets: list[np.ndarray], similarity: float = SIMILARITY) -> np.ndarray:
    """The smallest index connected to each set, two sets being linked if their Jaccard similarity is at least ``similarity``.

    Each set is compared with all later ones that it is not yet connected to and whose sizes allow the similarity.
    """
    n = np.array([len(x) for x in sets], np.int64)
    flat, start = np.concatenate(sets) if len(sets) else np.zeros(0, np.uint64), np.r_[0, np.cumsum(n)]
    up = np.arange(len(sets))
    for i in range(len(sets) - 1):
        j = np.arange(i + 1, len(sets))
        j = j[(up[j] != up[i]) & (np.minimum(n[i], n[j]) >= similarity * np.maximum(n[i], n[j]) - 1e-9)]
        # in parts, so that what is joined on the way need not be compared and memory stays small
        for part in np.array_split(j, max(1, -(-int(n[j].sum()) // (1 << 20)))) if len(j) else ():
            part = part[up[part] != up[i]]
            if not len(part):
                continue
            at = np.repeat(start[part] - np.r_[0, np.cumsum(n[part])[:-1]], n[part]) + np.arange(n[part].sum())
            other = flat[at]
            k = np.minimum(np.searchsorted(sets[i], other), n[i] - 1)
            both = np.add.reduceat((sets[i][k] == other).astype(np.int64), np.r_[0, np.cumsum(n[part])[:-1]])
            near = part[both >= similarity * (n[i] + n[part] - both) - 1e-9]
            for r in np.unique(up[near]).tolist():
                if r != up[i]:
                    lo, hi = sorted((r, int(up[i])))
                    up[up == hi] = lo
    return up


def exact_links(members: DataFrame, similarity: float = SIMILARITY, shard: int = EXACT_SHARD, shingle: int = WIDE_SHINGLE) -> DataFrame:
    """Links a > b between nodes (__node, __root, __t: a text as bytes) of one candidate group that connect all that are similar."""
    ordered = _dealt(members.withColumn("__route", F.col("__root")), shard, ["__node", "__t"])

    def found(node: list[int], sets: list[np.ndarray]) -> pa.RecordBatch:
        up, ids = exact_pairs(sets, similarity), np.array(node, np.int64)
        at = np.flatnonzero(up != np.arange(len(ids)))
        a, b = ids[at], ids[up[at]]
        return pa.RecordBatch.from_pydict({"a": np.maximum(a, b), "b": np.minimum(a, b)})

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, node, sets = None, [], []
        for whole in batches:
            for b in slices(whole, "__t", 8 << 20):
                for s, k, t in zip(*(b.column(n).to_pylist() for n in ("__shard", "__node", "__t")), strict=True):
                    if s != now and len(node) > 1:
                        yield found(node, sets)
                    if s != now:
                        now, node, sets = s, [], []
                    node.append(k)
                    sets.append(shingle_set(t, shingle))
        if len(node) > 1:
            yield found(node, sets)

    return ordered.mapInArrow(kernel, "a long, b long").distinct()


def simhash_dedup(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = SIMILARITY, tag: str = "query") -> DataFrame:
    """The columns of ``docs``, with one row of each group of near copies: that with the smallest key (null keys last).

    Near copies share at least ``similarity`` of their distinct five-word shingles: 128 minima select candidates at
    ``LOOSE``, and the shingle sets decide. Null and empty texts are copies of each other; shorter texts are one shingle;
    repeated rows are copies; an empty table gives an empty result.
    """
    prints = materialise(profiles(docs.withColumn("__row", F.monotonically_increasing_id()), text), tag)
    best = F.struct(F.col(key).isNull().alias("n"), F.col(key).alias("k"), F.col("__row").alias("r"))
    folded = materialise(prints.groupBy("__node").agg(F.min(best).alias("__own"), F.min("__fp").alias("__fp"), F.min("__sig").alias("__sig"), F.min("__keys").alias("__keys")), tag)
    loose = stars(similar_links(folded, similarity - (SIMILARITY - LOOSE)), tag)
    group = loose.union(loose.select("root", "root").distinct()).toDF("__node", "__root")
    member = folded.join(group, "__node").select("__node", "__root", F.col("__own")["r"].alias("__row"))
    texts = prints.select("__row", F.coalesce(F.col(text), F.lit("")).cast("binary").alias("__t"))
    star = stars(exact_links(member.join(texts, "__row").select("__node", "__root", "__t"), similarity), tag)
    root = folded.select("__node", "__own").join(star, folded["__node"] == star["node"], "left").select("__own", F.coalesce("root", "__node").alias("__root"))
    keep = root.groupBy("__root").agg(F.min("__own").alias("__best")).select(F.col("__best")["r"].alias("__row"))
    return prints.join(keep, "__row", "left_semi").select(*docs.columns)
