"""Corpus operators against brute force, on small tables with nulls, copies, long texts and clashing columns."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import Row
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from rankmerge.llm import byte_bpe, common, fingerprints, golay_simhash, interpolation, license_scan, mixing, substring_dedup, suffix_dedup, textkernel, topk_search, toxicity

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
SCHEMA = StructType([StructField("doc_id", LongType()), StructField("text", StringType()), StructField("lang", StringType()), StructField("source", StringType()), StructField("n_chars", LongType())])


def corpus(seed: int = 1, n: int = 60) -> list[tuple]:
    r = random.Random(seed)
    vocabulary = ["".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7))) for _ in range(150)] + ["É", "ñandú", "漢字", "A"]
    say = lambda k: " ".join(r.choice(vocabulary) for _ in range(k))
    shared = [say(60), say(25)]
    rows = []
    for i in range(n):
        t = say(r.choice([3, 20, 80, 200]))
        if i % 3 == 0:
            t = say(10) + " " + r.choice(shared) + "\n" + t
        if i % 7 == 0 and rows:
            t = r.choice(rows)[1]
        if i % 11 == 0:
            t = r.choice(["", None, " \n ", "one", "x" * 400, say(2000)])
        rows.append((i * 3, t, "en", r.choice(["a", "b", "ü", None]), 0))
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    common.ship(spark)
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3, "doc_id")


@pytest.fixture(scope="module")
def empty(spark):
    common.ship(spark)
    return spark.createDataFrame([], SCHEMA)


def texts(docs) -> dict:
    return {r.doc_id: r.text or "" for r in docs.collect()}


def words(text: str) -> list[bytes]:
    return WORD.findall(text.encode())


# --- kernel


def test_words_do_not_cross_rows():
    buf, off = textkernel.column_bytes(pa.array(["ab c", "d", None, "", " e f"]))
    s, e, first = textkernel.word_bounds(buf, off)
    raw = buf.tobytes()
    assert [raw[a:b] for a, b in zip(s, e)] == [b"ab", b"c", b"d", b"e", b"f"]
    assert first.tolist() == [0, 2, 3, 3, 3, 5]


def test_every_window_holds_its_anchor():
    r = np.random.default_rng(0)
    items = r.integers(0, 3, 400).astype(np.uint64)
    off = np.array([0, 5, 5, 150, 400])
    gram = textkernel.mix(textkernel.grams(textkernel.prefix(items, textkernel.BASES[0]), 4, textkernel.BASES[0]))
    at, first, last = textkernel.minimizers(gram, 4, 9, off)
    starts = [i for a, b in zip(first, last) for i in range(a, b + 1)]
    assert starts == [i for a, b in zip(off, off[1:]) for i in range(a, b - 8)]
    assert all(a <= p and p + 4 <= z + 9 for p, a, z in zip(at, last, first))


# --- 1


def test_fingerprints(docs):
    rows = {r.doc_id: r for r in fingerprints.next_fingerprints(docs, block_chars=3000).collect()}
    t = texts(docs)
    ids = sorted(t)
    for i, nxt in zip(ids, ids[1:] + ids[:1]):
        edited = t[i][: len(t[i]) - len(t[i]) // 2] + t[nxt][: len(t[i]) // 2]
        assert rows[i].n_chars == len(t[i])
        assert rows[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert rows[i].edited_fingerprint == fingerprints.fingerprint(pa.array([edited]))[0].tobytes().hex()
        assert (rows[i].near_next == 1) >= (t[i] == t[nxt])


def test_likeness_is_near_jaccard():
    r = random.Random(2)
    err = []
    for share in (0.2, 0.5, 0.8, 0.9):
        for _ in range(20):
            base = [str(r.random()) for _ in range(400)]
            cut = int(400 * share)
            other = base[:cut] + [str(r.random()) for _ in range(400 - cut)]
            sets = [set(zip(*(x[k:] for k in range(5)))) for x in (base, other)]
            fp = fingerprints.fingerprint(pa.array([" ".join(base), " ".join(other)]))
            err.append(fingerprints.likeness(fp[:1], fp[1:])[0] - len(sets[0] & sets[1]) / len(sets[0] | sets[1]))
    assert abs(np.mean(err)) < 0.02 and np.std(err) < 0.07


@pytest.mark.parametrize("bits", [1, 4, 8, 16])
def test_packing(bits):
    v = np.random.default_rng(1).integers(0, 1 << 60, (5, 64)).astype(np.uint64)
    p = fingerprints.packed_bits(v, bits)
    assert p.shape == (5, 64 * bits // 8)
    assert fingerprints.likeness(p, p, 64, bits).tolist() == [1.0] * 5


# --- 2


def test_interpolation_counts(docs):
    got = {r.doc_id: r for r in interpolation.interpolated_scores(docs, batch_bytes=4000).collect()}
    t = texts(docs)
    toks = {i: [w.lower() for w in words(x)] + [None] for i, x in t.items()}
    fold = {i: zlib.crc32(str(i).encode()) % 5 for i in t}
    c = Counter(w for i in t if fold[i] != 1 for w in toks[i])
    total, types = sum(c.values()), len(c)
    for i in t:
        base = sum(math.log10((c[w] + 0.5) / (total + 0.5 * (types + 1))) for w in toks[i])
        r = got[i]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (fold[i] == 1, len(toks[i]), sum(c[w] > 0 for w in toks[i]), total)
        assert r.base_score == pytest.approx(base)
        assert math.isfinite(r.score) and r.score < 0
    held = [i for i in t if fold[i] != 1]
    assert sum(got[i].score for i in held) > sum(got[i].base_score for i in held)


def test_mixtures_are_learned():
    sure = interpolation.learn_mixtures([(3, 0.5, 0.001, 100), (4, 0.0, 0.01, 100)], 1e-6)
    assert sure[3, 0] > 0.95 and sure[4, 1] > 0.95
    assert np.allclose(sure.sum(axis=1), 1) and sure[0, 0] == 0


# --- 3


def test_top_k(spark):
    common.ship(spark)
    r = np.random.default_rng(3)
    vectors = [(i, [float(x) for x in r.normal(size=8)]) for i in range(700)]
    vectors += [(700, None), (701, [1.0] * 7 + [float("nan")]), (702, [1.0] * 7 + [None]), (703, vectors[5][1]), (704, [0.0] * 8)]
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<float>").withColumn("score", F.lit("x"))
    got = sorted(map(tuple, topk_search.top_k(df, F.col("vec_id") % 50 == 0, block=16, query_block=4, group_rows=200).collect()))
    assert got == sorted(topk_search.inner_products(df, F.col("vec_id") % 50 == 0))


def test_top_k_few_rows(spark):
    df = spark.createDataFrame([(0, [1.0, 2.0]), (1, [0.5, -1.0])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in topk_search.top_k(df, F.col("vec_id") == 0).collect()] == [(0, 1, 1, 1024 * 512 - 2048 * 1024)]
    assert topk_search.top_k(df.limit(0), F.col("vec_id") == 0).count() == 0


# --- 4


def naive_kernel(s: str, t: str, p: int, decay: float) -> float:
    from itertools import combinations

    def feats(x):
        out = Counter()
        for c in combinations(range(len(x)), p):
            out["".join(x[i] for i in c)] += decay ** (c[-1] - c[0] + 1)
        return out

    a, b = feats(s), feats(t)
    return sum(v * b[k] for k, v in a.items())


def test_string_kernel():
    for s, t in (("idiot", "idiot"), ("id1iot", "idiot"), ("abcabc", "acb"), ("ab", "ab"), ("xyz", "abc")):
        got = toxicity.string_kernel(toxicity.as_codes([s], 8), toxicity.as_codes([t], 8))[0]
        assert got == pytest.approx(naive_kernel(s, t, 3, toxicity.DECAY))


def test_words_join_single_letters():
    w = toxicity.words_of(["You I D I O T!", "i-d.i*ot", "", None])
    spelled = {"".join(map(chr, c[c > 0])) for c in w.spell(np.arange(len(w.start)))}
    assert spelled == {"you", "idiot"}


def test_toxicity(spark):
    common.ship(spark)
    r = random.Random(5)
    base = [r[1] for r in corpus(7, 120) if r[1]]
    insults = ["numskull", "dimwit", "blockhead"]
    rows, labels = [], []
    for i in range(400):
        t = r.choice(base)[:400]
        bad = i % 4 == 0
        if bad:
            t = t[:100] + " " + r.choice(insults) + " " + t[100:]
        rows.append((i, t))
        labels.append((i, int(bad)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.train(toxicity.labelled_texts(docs, spark.createDataFrame(labels, "doc_id long, toxic int")))
    test = ["what a dimwit", "what a d-i-m-w-i-t", "what a dimxwit", "you b l o c k h e a d", "NUMSKULL!", "a calm day by the sea", "", None, base[3]]
    got = model.score(test)
    assert (got[:5] >= 0.5).all() and (got[5:] < 0.5).all()
    out = {x.doc_id: x.score for x in toxicity.score(docs, model).collect()}
    assert np.mean([(out[i] >= 0.5) == bool(y) for i, y in labels]) > 0.98


def test_toxicity_without_labels(spark, docs):
    model = toxicity.train(toxicity.labelled_texts(docs, spark.createDataFrame([], "doc_id long, toxic int")))
    assert {r.score for r in toxicity.score(docs, model).collect()} == {0.0}


# --- 5


def removed_words(t: dict, window: int) -> dict:
    seen, out = set(), {}
    for i in sorted(t):
        w = words(t[i])
        gone = set()
        for p in range(len(w) - window + 1):
            k = tuple(w[p : p + window])
            if k in seen:
                gone.update(range(p, p + window))
            seen.add(k)
        out[i] = (len(w), len(gone), b" ".join(x for p, x in enumerate(w) if p not in gone).decode())
    return out


@pytest.mark.parametrize("window,seed", [(20, 10), (6, 3)])
def test_substring_dedup(docs, window, seed):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in substring_dedup.substring_dedup(docs, window=window, seed=seed, batch_bytes=5000).collect()}
    assert got == removed_words(texts(docs), window)


def test_substring_dedup_within_a_text(spark):
    t = {0: " ".join(["a b c d e"] * 20), 1: "z " * 100}
    df = spark.createDataFrame(list(t.items()), "doc_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in substring_dedup.substring_dedup(df).collect()}
    assert got == removed_words(t, 20)


# --- 6


def fingerprint_of(text: str, k: int = 3) -> int:
    import xxhash

    w = [bytes(x + 32 if 65 <= x <= 90 else x for x in y) for y in words(text)]
    if not w:
        return 0
    s = [b" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    h = [xxhash.xxh64_intdigest(x, seed=42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprint_hash_is_sparks(spark):
    import xxhash

    got = spark.sql("select xxhash64('one two three') h").first().h & (1 << 64) - 1
    assert got == xxhash.xxh64_intdigest(b"one two three", seed=42)


def test_near_duplicates(spark):
    common.ship(spark)
    r = random.Random(9)
    t = {i: x or "" for i, x in ((row[0], row[1]) for row in corpus(4, 50))}
    long_ = " ".join("".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(600))
    for k in range(25):
        w = long_.split()
        w[r.randrange(600)] = "changed"
        t[1000 + k] = " ".join(w)
    df = spark.createDataFrame([(i, x or None) for i, x in t.items()], "doc_id long, text string")
    fp = {i: fingerprint_of(x) for i, x in t.items()}
    parent = {i: i for i in fp}
    changed = True
    while changed:
        changed = False
        for i in fp:
            for j in fp:
                if (fp[i] ^ fp[j]).bit_count() <= 3 and parent[i] != parent[j]:
                    parent[i] = parent[j] = min(parent[i], parent[j])
                    changed = True
    got = {x.doc_id: (x.fp & (1 << 64) - 1, x.component_id) for x in golay_simhash.near_duplicates(df).collect()}
    assert got == {i: (fp[i], parent[i]) for i in fp}


def test_golay_keys_miss_nothing():
    r = np.random.default_rng(1)
    a = r.integers(0, 1 << 63, 3000, dtype=np.uint64)
    b = a.copy()
    for _ in range(3):
        b ^= np.uint64(1) << r.integers(0, 64, 3000).astype(np.uint64)
    own = []
    for x in (a, b):
        w, k, s = golay_simhash.fuzzy_keys(x)
        own.append({c: set(zip(w[s == c].tolist(), k[s == c].tolist())) for c in (1, 2, 3)})
    met = {w for c, d in ((1, 2), (2, 1), (3, 3)) for w, _ in own[0][c] & own[1][d]}
    assert len(met) == 3000


def test_large_buckets_are_dealt(spark):
    r = np.random.default_rng(2)
    centre = int(r.integers(0, 1 << 62))
    fps = sorted({centre ^ (1 << int(a)) ^ (1 << int(b)) for a, b in r.integers(0, 63, (150, 2))})
    fps += [int(x) for x in r.integers(0, 1 << 62, 50)]
    df = spark.createDataFrame([(x,) for x in fps], "fp long")
    find = lambda rows, few: {r.node: r.root for r in golay_simhash.components(golay_simhash.near_fingerprints(df, bucket_rows=rows), few).collect()}
    assert find(4000, 1 << 20) == find(7, 1 << 20) == find(4000, 0)


# --- 7


def removed_bytes(t: dict, width: int) -> dict:
    seen, out = {}, {}
    for i in sorted(t):
        b = t[i].encode()
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - width + 1):
            if seen.setdefault(b[p : p + width], i) < i:
                gone[p : p + width] = True
        edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.astype(int), [0]])))
        out[i] = (len(b), bytes(np.frombuffer(b, np.uint8)[~gone]), [(int(x), int(y)) for x, y in zip(edge[::2], edge[1::2])])
    return out


@pytest.mark.parametrize("width,q", [(50, 24), (20, 16)])
def test_suffix_dedup(docs, width, q):
    got = {r.doc_id: (r.n_bytes, bytes(r.kept), [(x.start, x.end) for x in r.removed]) for r in suffix_dedup.suffix_dedup(docs, width=width, q=q, batch_bytes=5000).collect()}
    assert got == removed_bytes(texts(docs), width)


def test_suffix_dedup_text(spark):
    line = "señal " * 20
    df = spark.createDataFrame([(1, line, "x", "c"), (2, "é" + line + "ñ", "y", "d"), (None, None, None, None)], "doc_id long, text string, lang string, kept string")
    got = {r.doc_id: r for r in suffix_dedup.suffix_dedup(df, carry=("lang",), as_text=True).collect()}
    assert got[1].kept == line and got[2].kept == "éñ" and got[2].lang == "y" and got[None].kept == ""


# --- 8


def test_mixing(docs):
    rows = mixing.mix_sources(docs).collect()
    t = texts(docs)
    for r in rows:
        assert r["size"] == len(words(t[r.doc_id])) and r.taken <= 3 * r["size"]
    for s in {r.source for r in rows}:
        own = [r for r in rows if r.source == s]
        assert {r.source_size for r in own} == {sum(r["size"] for r in own)}
        assert abs(sum(r.taken for r in own) - own[0].target) <= max(r["size"] for r in own)
    assert sum({r.source: r.target for r in rows}.values()) == pytest.approx(sum(r["size"] for r in rows))
    assert sorted(map(tuple, rows), key=str) == sorted(map(tuple, mixing.mix_sources(docs.repartition(5)).collect()), key=str)


def test_mixes_are_nested(docs):
    total = sum(len(words(x)) for x in texts(docs).values())
    small, large = ({r.doc_id: r.copies for r in mixing.mix_sources(docs, total=total * k).collect()} for k in (0.3, 0.6))
    assert all(small[i] <= large[i] for i in small) and small != large


def water_fill(sizes: dict, weights: dict, total: float | None = None, cap: float = 3) -> dict:
    left, open_, out = float(sum(sizes.values()) if total is None else total), set(sizes), {}
    while open_:
        w = sum(weights[s] for s in open_)
        over = {s for s in open_ if left * weights[s] / w > cap * sizes[s]}
        if not over:
            return out | {s: left * weights[s] / w for s in open_}
        out |= {s: float(cap * sizes[s]) for s in over}
        left -= sum(out[s] for s in over)
        open_ -= over
    return out


def test_water_fill(spark):
    r = random.Random(4)
    for total in (None, 5.0, 1e6):
        for n in (1, 2, 7, 40):
            sizes = {**{f"s{i:02}": r.choice([0, 1, 5, 90, 1000]) for i in range(n)}, None: 3}
            order = sorted(x for x in sizes if x is not None) + [None]
            weights = {x: (1, 2, 3)[i % 3] for i, x in enumerate(order)}
            df = spark.createDataFrame(list(sizes.items()), "s string, size long")
            got = {x.s: x.target for x in mixing.targets(df, (1, 2, 3), total).collect()}
            assert got == pytest.approx(water_fill(sizes, weights, total))


def test_mixing_odd_tables(spark):
    rows = [(1, "a b c", None, 1), (1, "a b c", None, 1), (None, None, "x", 2), (2, "", "x", 3), (3, "q " * 500, "y", 4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size long").withColumn("target", F.lit("clash"))
    got = sorted((x.doc_id or 0, x["size"], x.taken) for x in mixing.mix_sources(df).collect())
    assert [x[:2] for x in got] == [(0, 0), (1, 3), (1, 3), (2, 0), (3, 500)] and got[1] == got[2] and got[0][2] == 0


# --- 9


def test_license_scan(spark):
    common.ship(spark)
    texts_ = [
        "Released under the MIT License.", "cc-by apache  license; CC BY", "gnu general public license", "gnu general public", None, "", "mit",
        "Permission is hereby granted, free of charge, to any kind person obtaining a copy of this software and associated documentation files, the software, to deal in the software without restriction",
        "ünder cc by", "mit license mit license mit license", "Licensed under the Apache License, Version 2.0. of the to in",
    ]
    df = spark.createDataFrame(list(enumerate(texts_)) + [(0, "cc by")], "doc_id long, text string").withColumn("words", F.lit(1)).withColumn("gram", F.lit(1))
    got = sorted(map(tuple, license_scan.license_scan(df).drop("spans", "score").collect()), key=str)
    want = []
    for i, t in [*enumerate(texts_), (0, "cc by")]:
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
        w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)
        places = [(k, lab) for phrase, lab in license_scan.PHRASES for k in range(len(w)) if w[k : k + len(phrase.split())] == phrase.split()]
        want.append((i, len(w), len(places), min((k for k, _ in places), default=None), max((k for k, _ in places), default=None), ",".join(sorted({x for _, x in places}))))
    assert [g[:6] for g in got] == sorted(want, key=str)
    labels = {(g[0], g[5]): g[6] for g in got}
    assert labels[7, ""] == "mit" and labels[10, "apache"] == "apache,apache-2.0" and labels[3, ""] == ""


# --- 10


@pytest.fixture(scope="module")
def vocabulary():
    return pytest.importorskip("rankmerge._tokenizer_assets")


def test_byte_bpe(docs, vocabulary):
    import tiktoken

    path = vocabulary.path("byte_bpe_50k.tiktoken")
    enc = tiktoken.Encoding("own", pat_str=vocabulary.PATTERN, mergeable_ranks=byte_bpe.load_ranks(path), special_tokens={})
    out = byte_bpe.bpe_encode(docs, path, decoded=True)
    t = texts(docs)
    got = {r.doc_id: r for r in out.collect()}
    for i, x in t.items():
        assert np.frombuffer(got[i].ids, "<u4").tolist() == enc.encode_ordinary(x)
        assert got[i].decoded == x.encode() and got[i].n_tokens == len(got[i].ids) // 4
    assert {r.doc_id: r.decoded for r in byte_bpe.bpe_decode(out, path).collect()} == {i: x.encode() for i, x in t.items()}


def test_byte_bpe_odd_texts(vocabulary):
    import tiktoken

    ranks = byte_bpe.load_ranks(vocabulary.path("byte_bpe_50k.tiktoken"))
    enc = tiktoken.Encoding("own", pat_str=vocabulary.PATTERN, mergeable_ranks=ranks, special_tokens={})
    r = random.Random(1)
    xs = ["".join(r.choice("ab aA1 \n'é漢🙂stmdrevl!  ") for _ in range(r.randint(0, 60))) for _ in range(3000)] + ["a" * 5000, "ab" * 3000, " " * 1000, "", "'re", "'r", "<|endoftext|>"]
    for m in (byte_bpe.Merges(ranks, vocabulary.PATTERN), byte_bpe.Merges(ranks, vocabulary.PATTERN + "|(?!)")):
        for x, got in zip(xs, m.encode(xs)):
            assert np.frombuffer(got, "<u4").tolist() == enc.encode_ordinary(x)


def test_byte_bpe_memory(vocabulary, monkeypatch):
    """a slice of new pieces took a worker 131 MB, and forming the tables of the vocabulary 131 MB."""
    import tiktoken
    import tracemalloc

    ranks = byte_bpe.load_ranks(vocabulary.path("byte_bpe_50k.tiktoken"))
    enc = tiktoken.Encoding("own", pat_str=vocabulary.PATTERN, mergeable_ranks=ranks, special_tokens={})
    r = random.Random(2)
    words = ["".join(r.choice("abcdefghijklmnoprstuv") for _ in range(r.randint(2, 9))) for _ in range(120_000)]
    xs = [" ".join(r.choices(words, k=r.choice([1, 50, 4000]))) for _ in range(400)]
    tracemalloc.start()
    try:
        m = byte_bpe.Merges(ranks, vocabulary.PATTERN)
        assert tracemalloc.get_traced_memory()[1] < 50 << 20
        tracemalloc.reset_peak()
        got = m.encode(xs)
        assert tracemalloc.get_traced_memory()[1] < 110 << 20
    finally:
        tracemalloc.stop()
    assert [np.frombuffer(x, "<u4").tolist() for x in got] == [enc.encode_ordinary(x) for x in xs]
    # what is known is bounded, and forgotten pieces are replayed again
    monkeypatch.setattr(byte_bpe, "CACHE", 1000)
    assert m.encode(xs[:40]) == got[:40] and m.encode(xs[40:90]) == got[40:90] and m.encode(xs[:40]) == got[:40]


# --- all: empty tables, repeated rows, clashing columns


def test_empty_tables(empty, vocabulary):
    assert fingerprints.next_fingerprints(empty).count() == 0
    assert interpolation.interpolated_scores(empty).count() == 0
    assert substring_dedup.substring_dedup(empty).count() == 0
    assert golay_simhash.near_duplicates(empty).count() == 0
    assert suffix_dedup.suffix_dedup(empty).count() == 0
    assert mixing.mix_sources(empty).count() == 0
    assert license_scan.license_scan(empty).count() == 0
    assert byte_bpe.bpe_encode(empty, vocabulary.path("byte_bpe_50k.tiktoken")).count() == 0


def test_null_and_repeated_rows(spark, vocabulary):
    rows = [(None, "some text that is here twice " * 9), (4, "some text that is here twice " * 9), (4, "some text that is here twice " * 9), (5, None), (4, "other")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for c in ("batch", "blob", "key", "fp", "kept", "size", "uid", "n_words", "id", "words"):
        df = df.withColumn(c, F.lit("clash"))
    df = df.withColumn("source", F.lit(None).cast("string"))
    path = vocabulary.path("byte_bpe_50k.tiktoken")
    outs = [fingerprints.next_fingerprints(df), interpolation.interpolated_scores(df), substring_dedup.substring_dedup(df), golay_simhash.near_duplicates(df), suffix_dedup.suffix_dedup(df), mixing.mix_sources(df), license_scan.license_scan(df), byte_bpe.bpe_encode(df, path)]
    for out in outs:
        assert out.count() == 5
    kept = [(r.doc_id, len(r.removed)) for r in suffix_dedup.suffix_dedup(df).collect()]
    assert sorted(kept, key=str) == [(4, 0), (4, 1), (4, 1), (5, 0), (None, 0)]


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    rows = [(r[0], r[1], r[2], r[3], len(r[1] or "")) for r in corpus(3, 80)]
    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([Row(doc_id=0, quality=1, toxic=0)]).write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    # stage by stage against the operators' own brute force
    one = corpus_pipeline.drop_toxic(spark, docs, str(tmp_path))
    assert one.count() == 80  # no toxic label: nothing is rejected
    two = corpus_pipeline.drop_near_duplicates(spark, docs, str(tmp_path))
    t = texts(docs)
    by: dict = {}
    for i in sorted(t):
        by.setdefault(fingerprint_of(t[i]), i)
    assert {r.doc_id for r in two.collect()} <= set(by.values())
    three = corpus_pipeline.drop_repeated_passages(spark, docs, str(tmp_path))
    want = removed_bytes(t, 50)
    assert {r.doc_id: r.text for r in three.collect()} == {i: w[1].decode("utf-8", "ignore") for i, w in want.items()}
    assert all(r.n_chars == len(r.text) for r in three.collect())
    four = Counter(r.doc_id for r in corpus_pipeline.mix(spark, docs, str(tmp_path)).collect())
    assert four == {r.doc_id: r.copies for r in mixing.mix_sources(docs).collect() if r.copies}
    five = corpus_pipeline.run(spark, str(tmp_path))
    assert five.count() > 0 and five.where("not decodes").count() == 0
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_duplicates", "repeated_passages", "mix", "tokens"]


def least_of_similar(t: dict, k: int = 5) -> set:
    low = {i: [bytes(c + 32 if 65 <= c <= 90 else c for c in x) for x in words(t[i])] for i in t}
    sets = {i: {b" ".join(w[p : p + k]) for p in range(max(1, len(w) - k + 1))} for i, w in low.items()}
    parent = {i: i for i in t}
    find = lambda i: i if parent[i] == i else find(parent[i])
    for i in t:
        for j in t:
            if i < j and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {find(i) for i in t}


def test_pipeline_keeps_one_of_similar_documents(spark):
    import corpus_pipeline

    r = random.Random(12)
    t = {i: x or "" for i, x in ((row[0], row[1]) for row in corpus(3, 80))}
    vocabulary = ["".join(r.choice("klmnopqr") for _ in range(5)) for _ in range(400)]
    for base in range(12):
        w = [r.choice(vocabulary) for _ in range(r.choice([60, 150, 400]))]
        t[1000 + 20 * base] = " ".join(w)
        for near in range(1, 8):  # similarities about 0.95 to 0.65
            x = list(w)
            for p in r.sample(range(len(w)), max(1, len(w) * near // 200)):
                x[p] = f"new{r.random()}"
            t[1000 + 20 * base + near] = " ".join(x).title() if near == 2 else " ".join(x)
    hot = " ".join(r.choice(vocabulary) for _ in range(90))  # a group that shares all but a word, and a passage of dissimilar texts
    for n in range(30):
        t[3000 + n] = f"{hot} tail{n}"
        t[4000 + n] = " ".join(hot.split()[:40] + [r.choice(vocabulary) for _ in range(60)])
    df = spark.createDataFrame([(i, x or None, "en", "a", len(x)) for i, x in t.items()], SCHEMA).repartition(5)
    common.ship(spark)
    want = least_of_similar(t)
    assert {x.doc_id for x in corpus_pipeline.drop_near_duplicates(spark, df, "").collect()} == want
    assert len(want) < len(t) - 60


def test_pipeline_drops_toxic_documents(spark, tmp_path):
    import corpus_pipeline

    common.ship(spark)
    r = random.Random(8)
    base = [x[1] for x in corpus(7, 120) if x[1]]
    rows, labels = [], []
    for i in range(300):
        t = r.choice(base)[:400]
        if i % 4 == 0:
            t = t[:100] + " " + r.choice(["numskull", "dimwit", "blockhead"]) + " " + t[100:]
        rows.append((i, t, "en", "a", len(t)))
        labels.append((i, int(i % 4 == 0)))
    df = spark.createDataFrame(rows, SCHEMA)
    spark.createDataFrame(labels, "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = sorted(tuple(x) for x in corpus_pipeline.drop_toxic(spark, df, str(tmp_path)).collect())
    model = toxicity.train(toxicity.labelled_texts(df, spark.read.parquet(f"{tmp_path}/labels.parquet")))
    assert kept == [x for x, s in zip(rows, model.score([x[1] for x in rows])) if s < 0.5]
    assert sum((i in {x[0] for x in kept}) == bool(toxic) for i, toxic in labels) < 6
