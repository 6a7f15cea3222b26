"""Repeated windows: hot anchors, periodic texts, suffix order, very long texts."""

import random

import numpy as np
import pytest

from rankmerge.llm import common, repeats, substring_dedup, suffix_dedup

from test_llm import removed_bytes, removed_words


@pytest.mark.parametrize("alphabet,width", [("ab", 16), ("ab\0", 20), ("abcdefgh", 50)])
def test_suffix_order(alphabet, width):
    r = random.Random(len(alphabet))
    parts = ["".join(r.choice(alphabet) for _ in range(r.randint(width, 200))) for _ in range(12)]
    parts += [parts[0][5:] + parts[1], "a" * 150, "ab" * 80]
    text = np.frombuffer("".join(parts).encode(), np.uint8)
    size = np.array([len(p) for p in parts])
    left = np.repeat(np.cumsum(size), size) - np.arange(len(text))
    pointer = suffix_dedup.refine(text, left, width)
    whole = np.flatnonzero(left >= width)
    order = whole[np.argsort(pointer[whole], kind="stable")]
    seen = [text[i : i + width].tobytes() for i in order]
    assert seen == sorted(seen)


def crowd(n: int) -> dict:
    """A short phrase in very many surroundings, some of which are alike."""
    r = random.Random(5)
    phrase = "one two three four five six seven eight nine ten eleven twelve"
    around = [" ".join(f"{r.choice('abcdefgh')}{r.randint(0, 30)}" for _ in range(6)) for _ in range(n // 2)]
    out = {i: f"{around[i % len(around)]} {phrase} {r.choice(around)} x{i}" for i in range(n)}
    return out | {n: "lorem " * 300, n + 1: "ab" * 400, n + 2: "lorem " * 100, n + 3: "a" * 300}


def test_hot_anchors_are_spread(spark):
    common.ship(spark)
    t = crowd(600)
    df = spark.createDataFrame(list(t.items()), "doc_id long, text string").repartition(3, "doc_id")
    got = {r.doc_id: (r.n_bytes, bytes(r.kept), [(x.start, x.end) for x in r.removed]) for r in suffix_dedup.suffix_dedup(df, batch_bytes=20_000).collect()}
    assert got == removed_bytes(t, 50)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in substring_dedup.substring_dedup(df, batch_bytes=20_000).collect()}
    assert got == removed_words(t, 20)
    # the phrase's anchor is hot in a batch of these texts
    import pyarrow as pa

    work = repeats.Repeats(suffix_dedup._runs(50, 24, "doc_id", "text"), None, None, None, 8, False)
    table = pa.table({"doc_id": pa.array(list(t), pa.int64()), "text": list(t.values())})
    assert work._round1(table)[5].any()


def test_texts_beyond_a_slice(spark):
    common.ship(spark)
    r = random.Random(9)
    vocabulary = ["".join(r.choice("abcdefghijklmnop") for _ in range(6)) for _ in range(3000)]
    long = " ".join(r.choice(vocabulary) for _ in range(240_000))  # over a slice of a megabyte
    shared = " ".join(r.choice(vocabulary) for _ in range(40))
    t = {1: shared + " first", 2: long[:800_000] + " " + shared + " " + long[800_000:], 3: long[1_100_000:1_101_000] + " tail"}
    df = spark.createDataFrame(list(t.items()), "doc_id long, text string")
    got = {x.doc_id: (x.n_bytes, bytes(x.kept), [(y.start, y.end) for y in x.removed]) for x in suffix_dedup.suffix_dedup(df).collect()}
    assert got == removed_bytes(t, 50)
    got = {x.doc_id: (x.n_words, x.n_removed, x.kept) for x in substring_dedup.substring_dedup(df).collect()}
    assert got == removed_words(t, 20)
