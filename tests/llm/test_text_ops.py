"""Text operators against brute force and edge cases: nulls, empty and long texts, ties, repeats, empty tables, clashing names."""

import math
import re
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from tests_llm_reference import WORDS, bit_print, group_roots, shingles
from ugcminer.llm import language_id, packing, quality_model, quality_rules, simhash, source_mixing, token_counts
from ugcminer.llm.queries import tokenizer_file

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
ODD = [(1, None, "en", "a", 0), (2, "", None, None, 0), (3, " \t\n", "en", "a", 3), (None, "one two three", "de", "b", 13), (5, "x " * 40_000, "en", "a", 80_000), (5, "x " * 40_000, "en", "a", 80_000), (6, "Ünïcode — 😀 <|endoftext|>  two  spaces\x1c.", "fr", "a.de", 30)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


def texts(n: int, seed: int = 0) -> list[str]:
    rng = np.random.default_rng(seed)
    words = ["alpha", "Beta,", "gamma.", "delta", "eps", "***", "Zeta", "eta", "theta", "iota", "kappa", "12", "x"]
    return [" ".join(rng.choice(words, rng.integers(0, 60))) + ("\nsame line here\nsame line here" if rng.random() < 0.3 else "") for _ in range(n)]


def base_counts(text: str | None) -> tuple[int, ...]:
    w = WORDS.findall(text or "")
    lines = [x for x in (text or "").split("\n") if WORDS.search(x)]
    grams: dict[tuple, list[int]] = {}
    for i in range(len(w) - 4):
        grams.setdefault(tuple(w[i : i + 5]), []).append(i)
    covered = {p for at in grams.values() if len(at) > 1 for i in at for p in range(i, i + 5)}
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), len(lines) - len(set(lines)), len(covered)


def test_quality_counts_against_brute_force(spark, odd):
    rows = [*ODD, *((100 + i, t, "en", "s", len(t)) for i, t in enumerate(texts(60)))]
    got = quality_rules.quality_report(spark.createDataFrame(rows, DOCS)).collect()
    want = sorted((str(r[0]), *base_counts(r[1])) for r in rows)
    assert sorted((str(r.doc_id), r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want
    for r in got:
        assert r.base_failed == (r.n_words < 10 or 100 * r.n_repeat_words > 20 * r.n_words) and not (r.base_failed and r.kept)
    assert quality_rules.quality_report(odd.limit(0)).count() == 0


def test_quality_fences_adapt_and_merge(spark):
    clean = "the quick brown fox jumps over a lazy dog near the old river bank today"
    noisy = " ".join(f"{w}***" for w in clean.split())
    rows = [(i, clean + f" {i} end", "en", "big", 0) for i in range(400)] + [(1000, noisy, "en", "big", 0), (1001, noisy, "en", "tiny", 0)] + [(2000 + i, noisy + f" {i}", "xx", "noisy", 0) for i in range(300)]
    kept = {r.doc_id: r.kept for r in quality_rules.quality_report(spark.createDataFrame(rows, DOCS)).collect()}
    assert all(kept[i] for i in range(400)) and not kept[1000] and not kept[1001]
    assert all(kept[2000 + i] for i in range(300))  # symbols are usual there
    docs = spark.createDataFrame(rows, DOCS).withColumn("rate", F.lit(1)).withColumn("level", F.lit("mine"))
    out = quality_rules.quality_filter(docs)
    assert out.columns == docs.columns and out.count() == sum(kept.values())


def test_every_rate_can_reject(spark):
    words = lambda k, n: [f"word{k}x{i}" for i in range(n)]
    rows = [(i, " ".join(words(i, 60)), "en", "big", 0) for i in range(300)]
    rows.append((900, "\n--\n".join(" ".join(words(900 + i, 4)) for i in range(30)), "en", "big", 0))  # lines
    rows.append((901, " ".join(words(901, 90) + words(901, 7)), "en", "big", 0))  # repeats
    rows.append((902, " ".join(w * 3 for w in words(902, 60)), "en", "big", 0))  # long words
    rows.append((903, " ".join(w[:1] for w in "abcdefghijklmnopqrstuvwxyz"), "en", "big", 0))  # short words
    rows.append((904, " ".join(words(904, 59)) + " #", "en", "big", 0))  # symbols
    got = {r.doc_id: r for r in quality_rules.quality_report(spark.createDataFrame(rows, DOCS)).collect()}
    assert not any(r.base_failed for r in got.values())
    assert {d for d, r in got.items() if not r.kept} == {900, 901, 902, 903, 904}


def test_fences_differ_between_groups_of_the_given_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    marked = F.when(F.col("source") == "src3", F.regexp_replace("text", "(?<=e) ", " # ")).otherwise(F.col("text"))
    counted = quality_rules.materialise(quality_rules.with_counts(docs.withColumn("text", marked), keep=("doc_id",)))
    f = quality_rules.group_fences(counted).collect()
    for limit in ("symbols_hi", "lines_hi", "repeats_hi", "length_hi", "length_lo"):
        assert len({r["__f"][limit] for r in f}) > 1, limit
    q = quality_rules.judged(counted).filter("NOT __base_failed").select("__q.*", "__kept").collect()
    assert 0.8 < np.mean([r["__kept"] for r in q]) < 0.99
    for rate in ("symbols", "lines", "repeats", "length"):  # no constant gives the same decisions
        assert max(r[rate] for r in q if r["__kept"]) > min(r[rate] for r in q if not r["__kept"])


def test_quality_filter_passes_any_column(spark, odd):
    rows = [*ODD, (50, " ".join(f"w{i}" for i in range(30)), None, None, 1), (50, " ".join(f"w{i}" for i in range(30)), None, None, 1)]
    docs = spark.createDataFrame(rows, DOCS).withColumns({"__q": F.lit(1), "__row": F.lit(2), "__lang": F.lit(3), "__q_n": F.lit(4), "__kept": F.lit(5), "a.b": F.lit(6)})
    got = quality_rules.quality_filter(docs)
    assert got.columns == docs.columns and [(r.doc_id, r["__q"], r["__row"], r["__lang"], r["__q_n"], r["__kept"], r["a.b"]) for r in got.collect()] == [(50, 1, 2, 3, 4, 5, 6)] * 2
    assert quality_rules.quality_filter(docs.limit(0)).count() == 0


def test_token_counts(spark, odd):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path := tokenizer_file("byte_bpe_50k.json"))
    got = sorted(map(tuple, token_counts.count_tokens(odd, path).select("n_bytes", "n_tokens", "over_limit").collect()))
    n = [(len((r[1] or "").encode()), len(tok.encode(r[1] or "", add_special_tokens=False).ids)) for r in ODD]
    assert got == sorted((b, k, k > 512) for b, k in n)
    assert token_counts.count_tokens(odd.limit(0), path).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet="aB'sé1 .,\n\t 　\x1c<|endoftext|>", max_size=40))
def test_piece_counts_and_ids_equal_the_library(text):
    from tokenizers import Tokenizer

    import pyarrow as pa

    a = token_counts.worker_counter(p := tokenizer_file("byte_bpe_50k.json"), type("B", (), {"value": {}})())
    assert a.counts(pa.array([text, None, text + " b"])).tolist() == [len(a.tokenizer.encode(t, add_special_tokens=False).ids) for t in (text, "", text + " b")]
    e = packing.worker_encoder(tokenizer_file("word_bpe_49k.json"))
    assert np.frombuffer(e.encode(pa.array([text]))[0], e.dtype).tolist() == e.tokenizer.encode(text, add_special_tokens=False).ids
    assert Tokenizer and p


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 5000), max_size=60))
def test_arrangement_holds_every_id_once(lengths):
    seen = {d: [] for d in range(len(lengths))}
    bins = packing.arrange(lengths, 2048)
    for b in bins:
        assert 0 < sum(n for _, _, n in b) <= 2048
        for d, s, n in b:
            seen[d].append((s, s + n))
    for d, n in enumerate(lengths):
        at = 0
        for s, e in sorted(seen[d]):
            assert s == at
            at = e
        assert at == n
    assert len(bins) <= -(-sum(lengths) // 2048) + sum(n % 2048 == 0 for n in lengths) * 0 + 1


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 50), min_size=1, max_size=40))
def test_tournament_is_first_fit(sizes):
    tree, free = packing.Tournament(len(sizes), 50), [50] * len(sizes)
    for s in sorted(sizes, reverse=True):
        want = next(i for i, f in enumerate(free) if f >= s)
        assert tree.first_fit(s) == want
        free[want] -= s


def test_packing_round_trip(spark, odd):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path := tokenizer_file("word_bpe_49k.json"))
    p = packing.pack(odd.withColumn("start", F.lit("mine")), path, group_docs=3, with_ids=True).collect()
    ids = [np.array([*tok.encode(r[1] or "", add_special_tokens=False).ids, 1], "<u4") for r in ODD]
    assert sum(r.length for r in p) == sum(map(len, ids))
    for r in p:
        assert r.ids_crc32 == zlib.crc32(bytes(r.ids)) and len(r.ids) == 4 * r.length
    one = sorted((r for r in p if r.doc_id == 6), key=lambda r: r.start)
    assert b"".join(bytes(r.ids) for r in one) == ids[-1].tobytes()
    by = {}
    for r in p:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for s in by.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 2048
    assert packing.pack(odd.limit(0), path).count() == 0


@pytest.mark.parametrize("capacity", [1, 3, 8])
def test_whole_sequences_are_digested_before_the_shuffle(spark, odd, capacity):
    """Texts that end exactly with a sequence, or one id behind it, give the digests of their ids."""
    path = tokenizer_file("word_bpe_49k.json")
    docs = odd.filter("doc_id <> 6 or doc_id is null").unionByName(spark.createDataFrame([(50 + k, "cat " * k, "en", "s", 0) for k in range(17)], DOCS))
    at = lambda rows: sorted((str(r.doc_id), r.start, r.length, r.ids_crc32, r.doc_tokens, r.sequence_id, r.offset) for r in rows)
    full = packing.pack(docs, path, capacity=capacity, group_docs=3, with_ids=True).collect()
    assert {r.doc_tokens % capacity for r in full} == {*range(capacity)} and all(r.ids_crc32 == zlib.crc32(bytes(r.ids)) and len(r.ids) == 4 * r.length for r in full)
    assert at(full) == at(packing.pack(docs, path, capacity=capacity, group_docs=3).collect())
    tails = packing.tokenised(docs, path, ("doc_id",), "text", 1, capacity).select(F.max(F.length("__tail"))).first()[0]
    assert tails <= 2 * (capacity - 1)


def test_simhash_against_brute_force(spark, odd):
    base = texts(40, 3)
    rows = [*((i, t, "en", "s", 0) for i, t in enumerate(base)), *((100 + i, t.upper() if i % 2 else t + " end", "en", "s", 0) for i, t in enumerate(base[:20])), (200, None, "en", "s", 0), (201, "", "en", "s", 0)]
    got = {r.doc_id: r for r in simhash.simhash_report(spark.createDataFrame(rows, DOCS)).collect()}
    prints = [bit_print(r[1]) for r in rows]
    roots = group_roots(prints)
    least = {}
    for r, k in zip(rows, roots, strict=True):
        least[k] = min(least.get(k, r[0]), r[0])
    for r, f, k in zip(rows, prints, roots, strict=True):
        assert got[r[0]].fingerprint == f"{f:016x}" and got[r[0]].component_id == least[k]
    assert simhash.simhash_report(odd).count() == len(ODD) and simhash.simhash_report(odd.limit(0)).count() == 0


def test_dedup_against_brute_force(spark, odd):
    rng = np.random.default_rng(9)
    vocab = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(vocab, n)) for n in (12, 40, 80, 150, 300, 300, 20, 60)]
    rows = list(enumerate(base))
    for k, t in enumerate(base):
        for edits in (0, 1, 2, 40):
            w = t.split()
            for at in rng.choice(len(w), min(edits, len(w)), replace=False):
                w[at] = "changed"
            rows.append((len(rows), " ".join(w)))
    rows += [(len(rows), None), (len(rows) + 1, ""), (len(rows) + 2, "few words")]
    docs = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], DOCS).withColumn("root", F.lit(1))
    sets = [shingles(t) for _, t in rows]
    score = lambda i, j: len(sets[i] & sets[j]) / len(sets[i] | sets[j])
    sure, maybe = list(range(len(rows))), list(range(len(rows)))

    def find(up, i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            for up, least in ((sure, 0.9), (maybe, 0.7)):
                if score(i, j) >= least:
                    a, b = find(up, i), find(up, j)
                    up[max(a, b)] = min(a, b)
    kept = simhash.simhash_dedup(docs)
    ids = {r.doc_id for r in kept.collect()}
    assert kept.columns[-1] == "root"
    for i in range(len(rows)):  # what is surely a copy is gone, what is surely none stays
        if find(sure, i) != i:
            assert i not in ids
        if find(maybe, i) == i:
            assert i in ids
    assert simhash.simhash_dedup(odd).count() == 4 and simhash.simhash_dedup(odd.limit(0)).count() == 0


def test_dedup_is_exact_near_the_threshold(spark):
    rng = np.random.default_rng(5)
    rows, gone = [], set()
    for k in range(120):  # pairs without a third copy, of similarity 0.74 to 0.86
        w = [f"w{x}" for x in rng.integers(0, 1 << 40, 104)]
        other = w[: -8 - k % 9] + [f"v{x}" for x in rng.integers(0, 1 << 40, k % 9)]
        rows += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(other))]
        a, b = (shingles(t) for _, t in rows[-2:])
        if len(a & b) >= 0.8 * len(a | b):
            gone.add(2 * k + 1)
    docs = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], DOCS)
    assert 20 < len(gone) < 100
    assert {r.doc_id for r in simhash.simhash_dedup(docs).collect()} == {i for i, _ in rows} - gone


def test_large_candidate_groups_are_dealt_out(spark):
    rng = np.random.default_rng(6)
    base = [f"w{i}" for i in range(60)]
    texts_ = [" ".join(base[: rng.integers(20, 60)] + [f"v{k}"]) for k in range(60)]
    sets = [simhash.shingle_set(t.encode()) for t in texts_]
    members = spark.createDataFrame([(k, 1, bytearray(t.encode())) for k, t in enumerate(texts_)], "__node bigint, __root bigint, __t binary")
    star = {r.node: r.root for r in simhash.stars(simhash.exact_links(members, shard=16)).collect()}
    up = list(range(60))
    for i in range(60):
        for j in range(i):
            n = len(set(sets[i].tolist()) & set(sets[j].tolist()))
            if n >= 0.8 * (len(sets[i]) + len(sets[j]) - n):
                up = [min(up[i], up[j]) if u in (up[i], up[j]) else u for u in up]
    assert [star.get(k, k) for k in range(60)] == up == simhash.exact_pairs(sets).tolist()


def test_minima_estimate_similarity():
    rng = np.random.default_rng(1)
    words = [f"w{i}" for i in rng.integers(0, 10_000, 3000)]
    for edits in (5, 30, 60, 120):
        other = list(words)
        for at in rng.choice(len(words), edits, replace=False):
            other[at] = "x"
        a, b = " ".join(words), " ".join(other)
        (_, s, _), (_, t, _) = simhash.profile(a.encode()), simhash.profile(b.encode())
        real = len(shingles(a) & shingles(b)) / len(shingles(a) | shingles(b))
        assert abs(np.mean(np.frombuffer(s, np.uint8) == np.frombuffer(t, np.uint8)) - real) < 0.15


@settings(max_examples=30, deadline=None)
@given(st.lists(st.lists(st.integers(0, 63), max_size=6), min_size=1, max_size=60), st.integers(0, 2))
def test_tree_links_and_keys_lose_no_pair(flips, extra):
    fp = np.unique(np.array([sum(1 << b for b in set(f)) for f in flips], np.uint64))
    up = simhash.spanning(len(fp), simhash.Forest(np.zeros(len(fp), int), fp).links(3))
    assert up.tolist() == group_roots([int(x) for x in fp])
    keys = simhash.masks(1 << (20 + 9 * extra))
    for a in fp.tolist():
        for b in fp.tolist():
            if (a ^ b).bit_count() <= 3:
                assert any(a & m == b & m for m in keys)


def test_large_buckets_are_dealt_out(spark):
    rng = np.random.default_rng(2)
    x = np.unique([sum(1 << int(b) for b in rng.choice(40, rng.integers(0, 5), replace=False)) for _ in range(400)])
    df = spark.createDataFrame([(int(v),) for v in x], "__fp bigint")
    links = simhash.near_links(df, shard=64)
    star = {r.node: r.root for r in simhash.stars(links).collect()}
    roots = group_roots([int(v) for v in x])
    assert [star.get(int(v), int(v)) for v in x] == [int(x[r]) for r in roots]


def test_mixture(spark, odd):
    rows = [(i, "w " * (1 + i % 17), "en", f"s{i % 4}" if i % 9 else None, 0) for i in range(300)] + [(900, "w " * 9, "en", "zz", 0)]
    docs = spark.createDataFrame(rows, DOCS)
    got = source_mixing.mix_report(docs).collect()
    size, weight = {}, {}
    for r in rows:
        size[r[3]] = size.get(r[3], 0) + len(WORDS.findall(r[1]))
    for k, s in enumerate(sorted(size, key=lambda s: (s is None, s or ""))):
        weight[s] = k % 3 + 1
    target, open_, left = {}, set(size), float(sum(size.values()))
    while True:
        share = {s: left * weight[s] / sum(weight[o] for o in open_) for s in open_}
        full = [s for s in open_ if share[s] > 3 * size[s]]
        if not full:
            break
        for s in full:
            target[s] = 3.0 * size[s]
            left -= target[s]
            open_.remove(s)
    target |= {s: share[s] for s in open_}
    taken = {}
    for r in got:
        src = rows[r.doc_id][3] if r.doc_id < 900 else "zz"
        assert r.source_size == size[src] and r.target == pytest.approx(target[src]) and 0 <= r.taken <= 3 * r.size
        taken[src] = taken.get(src, 0) + r.taken
    assert all(abs(taken[s] - target[s]) <= 1 for s in size)
    pos = [r.position for r in got if r.position is not None]
    assert pos == sorted(pos) and 0 <= pos[0] and pos[-1] <= 1
    assert sorted(map(tuple, source_mixing.mix_report(docs.repartition(7)).collect()), key=str) == sorted(map(tuple, got), key=str)
    stream = source_mixing.mix_documents(docs.withColumn("turns", F.lit("mine")))
    words = stream.groupBy("doc_id").agg(F.sum(source_mixing.n_words("text")).alias("n")).collect()
    assert {r.doc_id: r.n for r in words} == {r.doc_id: r.taken for r in got if r.taken}
    assert source_mixing.mix_report(odd).count() == len(ODD) and source_mixing.mix_report(odd.limit(0)).count() == 0


def test_schedule_inverts_its_integral(spark):
    knots = ((0.0, 1.0), (0.5, 3.0), (1.0, 0.0))
    total = source_mixing.integral(knots)
    df = spark.range(0, 101).select((F.col("id") / 100.0).alias("p")).withColumn("t", source_mixing.demand_time(knots, F.col("p")))
    for r in df.collect():
        t = r.t
        area = t + 2 * t * t if t <= 0.5 else 1.0 + 3 * (t - 0.5) - 3 * (t - 0.5) ** 2
        assert area == pytest.approx(r.p * total, abs=1e-9)


def test_languages(spark, odd):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train_language_model(docs)
    assert model.languages == ["de", "en", "es", "fr"]
    sample = docs.filter("doc_id < 40").collect()
    for r in sample:
        n, mean = model.mean(r.text.encode())
        assert n == len(language_id.grams(r.text.encode()))
        assert mean == pytest.approx(np.mean([model.table[g].astype(float) for g in language_id.grams(r.text.encode())], axis=0).tolist(), rel=1e-5)
        if n > 40:
            assert model.languages[int(np.argmax(mean))] == r.lang
    wrong = docs.withColumn("lang", F.when(F.col("doc_id") % 10 == 0, "xx").otherwise(F.col("lang")))
    out = {r.doc_id: r for r in language_id.language_report(wrong).collect()}
    truth = {r.doc_id: r.lang for r in docs.collect()}
    assert np.mean([out[d].lang == truth[d] for d in truth]) > 0.99 and np.mean([out[d].kept for d in truth]) > 0.99
    assert language_id.language_report(odd).count() == len(ODD) and language_id.language_report(odd.limit(0)).count() == 0
    kept = language_id.language_filter(odd.withColumn("__x", F.lit(1)).withColumnRenamed("__x", "probability"))
    assert kept.columns[-1] == "probability"


def test_evidence_is_weighed(spark):
    m = language_id.GramModel(["aa", "bb"], np.zeros((1 << language_id.BITS, 2), np.float32))
    rows = [(i, "aa", "h1") for i in range(50)] + [(100, None, "h1"), (101, "bb", "h1"), (102, None, "new"), (103, "bb", "new")]
    df = spark.createDataFrame(rows, "doc_id bigint, lang string, source string")
    src = df.select(*language_id.evidence(F.struct("doc_id"), F.col("source"), F.col("lang"), F.lit(None).cast("string"), F.lit("")))
    r = {x["__row"]["doc_id"]: x for x in language_id.fuse(src, m).collect()}
    assert r[100]["__lang"] == "aa" and r[100]["__probability"] > 0.8  # the host's prior
    assert r[103]["__lang"] == "bb" and r[101]["__probability"] < 0.9


def brute_grams(text: str) -> list[int]:
    b = [32, *text.encode(), 32]
    f = [x + 32 if 65 <= x <= 90 else x if 97 <= x <= 122 or x >= 128 else 32 for x in b]
    for i in range(1, len(f)):
        if f[i - 1] == 0xC3 and 0x80 <= b[i] <= 0x9E and b[i] != 0x97:
            f[i] = b[i] + 32
    return [((x << 16 | y << 8 | z) * 0x9E3779B1 % (1 << 32)) >> 16 for x, y, z in zip(f, f[1:], f[2:], strict=False) if (x, y) != (32, 32)]


def brute_languages(rows: list[tuple], min_rows: int = 20) -> dict:
    """doc_id -> (lang, probability, text_lang, kept) of rows (doc_id, text, declared, host), by loops over dictionaries."""
    code = lambda x: (re.match("[A-Za-z]{2,8}", (x or "").strip()) or [None])[0]
    said = [code(r[2]).lower() if code(r[2]) else None for r in rows]
    n = {x: said.count(x) for x in set(said) - {None}}
    names = sorted(x for x in n if n[x] >= min_rows) or sorted(n)
    grams_ = [brute_grams(r[1] or "") for r in rows]
    counts = {x: {} for x in names}
    for g, d in zip(grams_, said, strict=True):
        for x in g if d in counts else ():
            counts[d][x] = counts[d].get(x, 0) + 1
    total = {x: sum(counts[x].values()) + 0.5 * (1 << 16) for x in names}
    spread = lambda x, t: [0.0] * len(names) if x not in names else [math.log(t) if x == y else math.log((1 - t) / max(1, len(names) - 1)) for y in names]
    soft = lambda v: [math.exp(x - max(v)) / sum(math.exp(y - max(v)) for y in v) for x in v]
    parts = lambda h: ((h or ""), ".".join((h or "").split(".")[-2:]), (h or "").rpartition(".")[2] if "." in (h or "") else "")
    mean, logs, sums = [], [], {}
    for (_, _, _, host), d, g in zip(rows, said, grams_, strict=True):
        mean.append([sum(math.log((counts[x].get(y, 0) + 0.5) / total[x]) for y in g) / max(1, len(g)) for x in names])
        hint = spread(language_id.SUFFIX_LANGUAGE.get(parts(host)[2].lower()), 0.8)
        logs.append([m * min(len(g), 50) + a + b for m, a, b in zip(mean[-1], spread(d, 0.9), hint, strict=True)])
        for key in ((), ("x", parts(host)[2]), ("d", parts(host)[1]), ("h", host)):
            sums[key] = [a + b for a, b in zip(sums.get(key, [0.0] * len(names)), soft(logs[-1]), strict=True)]
    out = {}
    for (doc, _, _, host), d, g, m, v in zip(rows, said, grams_, mean, logs, strict=True):
        prior = [1 / len(names)] * len(names)
        for key in ((), ("x", parts(host)[2]), ("d", parts(host)[1]), ("h", host)):
            prior = [(c + 20 * p) / (sum(sums[key]) + 20) for c, p in zip(sums[key], prior, strict=True)]
        post = soft([x + math.log(p) for x, p in zip(v, prior, strict=True)])
        like = not g or max(m) > -16 * math.log(2)
        best = names[post.index(max(post))]
        stays = not like and d is not None and d not in names
        lang, p = (d, 0.9) if stays else (best, max(post))
        out[doc] = (lang, p, names[m.index(max(m))] if g else None, (stays or like) and p >= 0.6)
    return out


def test_languages_against_brute_force(spark, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").filter("doc_id < 150").collect()
    rows = [(r.doc_id, r.text[:1500], r.lang if r.doc_id % 7 else "EN-us", ["a.example.de", "b.example.de", "c.org", None, "one"][r.doc_id % 5]) for r in docs]
    rows += [(1000, None, "xx", "c.org"), (1001, "", None, None), (1002, "\u0416\u0429\u042e " * 30, "ru", "c.org"), (1003, "\u0416\u0429\u042e " * 30, None, "c.org"), (1004, "x " * 40_000, "fr", "")]
    want = brute_languages(rows)
    table = spark.createDataFrame([(i, t, d, h, 0) for i, t, d, h in rows], DOCS)
    for hot in (1024, 3):  # few and many hosts taken for hot ones
        monkeypatch.setattr(language_id, "HOT", hot)
        got = {r.doc_id: (r.lang, r.probability, r.text_lang, r.kept) for r in language_id.language_report(table).collect()}
        assert got.keys() == want.keys() and want[1002][0] == "ru"
        for d, (lang, p, by_text, kept) in want.items():
            assert got[d][0] == lang and got[d][1] == pytest.approx(p, abs=2e-4) and got[d][2:] == (by_text, kept), d
    clash = table.withColumns({"__t": F.lit(1), "__host": F.lit(2), "__row": F.lit(3), "__logs": F.lit(4)})
    kept = language_id.language_filter(clash)
    assert kept.columns == clash.columns and {(r.doc_id, r.lang, r["__t"], r["__row"]) for r in kept.collect()} == {(d, x[0], 1, 3) for d, x in want.items() if x[3]}


def test_every_declared_language_is_a_class(spark):
    rng = np.random.default_rng(4)
    letters = [chr(c) for c in range(0x4E00, 0x4E00 + 80 * 30)]  # 80 invented languages with 30 letters each
    say = lambda k: "".join(rng.choice(letters[30 * k : 30 * k + 30], 40))
    name = lambda k: "q" + chr(97 + k // 26) + chr(97 + k % 26)
    rows = [(k * 100 + i, say(k), name(k) if i else None, "s", 0) for k in range(80) for i in range(24)]
    got = {r.doc_id: r for r in language_id.language_report(spark.createDataFrame(rows, DOCS)).collect()}
    assert all(got[k * 100 + i].lang == name(k) and got[k * 100 + i].kept for k in range(80) for i in range(24))


def test_page_languages(spark):
    sf = "/root/testdata/sf0.01"
    model = language_id.train_language_model(spark.read.parquet(f"{sf}/documents.parquet"))
    texts_ = {r.lang: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").filter("length(text) > 400").orderBy(F.desc("doc_id")).limit(200).collect()}
    page = lambda t, tag="": f"<html{tag}><head><style>b {{}}</style><script>if (a < b) x()</script></head><body><p>{t}</p><!-- note --></body></html>"
    rows = [(k, f"http://h{k}.org/x", page(t[:400])) for k, t in enumerate(texts_.values())]
    rows += [(100, "http://a.de/x", page("")), (101, "http://a.org/fr/x", page("", ' lang="fr"')), (102, None, None), (103, "", ""), (104, "http://b.org/es/x", "<p>no"), (104, "http://b.org/es/x", "<p>no")]
    got = {}
    for r in language_id.page_languages(spark.createDataFrame(rows, "page_id bigint, url string, html string"), model).collect():
        got.setdefault(r.page_id, []).append(r)
    assert [got[k][0].lang for k in range(len(texts_))] == list(texts_) and all(got[k][0].kept for k in range(len(texts_)))
    assert got[100][0].lang == "de" and got[100][0].host == "a.de" and got[101][0].lang == "fr" and got[101][0].probability > got[100][0].probability
    assert len(got[102]) == len(got[103]) == 1 and len(got[104]) == 2 and got[104][0] == got[104][1]
    assert language_id.page_languages(spark.createDataFrame([], "page_id bigint, url string, html string"), model).count() == 0


def test_quality_model_on_held_out_rows(spark, odd):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    s = quality_model.quality_scores(docs, labels).join(labels.select("doc_id", "quality"), "doc_id").filter("held_out").collect()
    assert np.mean([r.predicted == r.quality for r in s]) > 0.95 and all(0 <= r.score <= 1 for r in s)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in s)
    got = quality_model.quality_scores(odd, labels.limit(0)).collect()
    assert len(got) == len(ODD) and all(r.score == 0.5 for r in got)
    assert quality_model.quality_scores(odd.limit(0), labels).count() == 0


def test_dual_descent_reaches_the_primal_optimum():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(60, 6))
    y = np.where(x @ rng.normal(size=6) + 0.3 * rng.normal(size=60) > 0, 1.0, -1.0)
    w = quality_model.dual_descent([(np.arange(6), r) for r in x], y, 1.0, epochs=400)[:6]
    primal = lambda v: 0.5 * v @ v + np.maximum(0, 1 - y * (x @ v)).sum()
    assert all(primal(w) <= primal(w + d) + 1e-3 for d in rng.normal(scale=0.05, size=(200, 6)))


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=60))
def test_features_are_distinct_and_total(text):
    f = quality_model.features(text)
    assert len(set(f.tolist())) == len(f) and (len(f) == 0 or f.max() < 1 << quality_model.BITS)
