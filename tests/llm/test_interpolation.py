"""Deleted interpolation against a plain computation over token lists."""

import math
import zlib
from collections import Counter, defaultdict

import pytest

from rankmerge.llm import common, interpolation

from test_llm import corpus, words


def plain_scores(t: dict) -> dict:
    toks = {i: ["<s>"] + [w.lower() for w in words(x)] + [None] for i, x in t.items()}
    fold = {i: zlib.crc32(str(i).encode()) % 5 for i in t}

    def counts(folds):
        one, two = Counter(), Counter()
        for i, x in toks.items():
            if fold[i] in folds:
                one.update(x)
                two.update(zip(x, x[1:]))
        return one, two, sum(n for w, n in one.items() if w != "<s>"), sum(w != "<s>" for w in one)

    bucket = lambda c: min(int(c).bit_length(), interpolation.CONTEXTS - 1)
    one, two, total, types = counts({2, 3, 4})
    by = defaultdict(list)
    for i, x in toks.items():
        if fold[i] == 0:
            for p, w in zip(x, x[1:]):
                by[bucket(one[p])].append((two[p, w] / max(one[p], 1), one[w] / max(total, 1), 1 / (types + 1)))
    mixture = {}
    for b, rows in by.items():
        lam = [0.3, 0.6, 0.1]
        for _ in range(60):
            gained = [1e-3] * 3
            for f in rows:
                z = sum(x * y for x, y in zip(lam, f))
                gained = [g + x * y / z for g, x, y in zip(gained, lam, f)]
            lam = [g / sum(gained) for g in gained]
        mixture[b] = lam
    mixture = {b: mixture.get(b, [0.3, 0.6, 0.1]) for b in range(interpolation.CONTEXTS)}
    mixture[0] = [0, *(x / (mixture[0][1] + mixture[0][2]) for x in mixture[0][1:])]
    one, two, total, types = counts({0, 2, 3, 4})
    out = {}
    for i, x in toks.items():
        s = 0.0
        for p, w in zip(x, x[1:]):
            a, b, c = mixture[bucket(one[p])]
            s += math.log10(a * two[p, w] / max(one[p], 1) + b * one[w] / max(total, 1) + c / (types + 1))
        out[i] = s
    return out


@pytest.mark.parametrize("batch_bytes", [3000, 1 << 22])
def test_scores(spark, batch_bytes):
    common.ship(spark)
    rows = [(r[0], r[1] or "") for r in corpus(4, 150)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4, "doc_id")
    want = plain_scores(dict(rows))
    got = {r.doc_id: r.score for r in interpolation.interpolated_scores(df, batch_bytes=batch_bytes).collect()}
    # cells of an eighth of an octave stand for their mean estimates
    assert got == pytest.approx(want, rel=1e-3)


def test_a_changed_batch_is_an_error(spark):
    import pyarrow as pa

    t = interpolation.Tokens(pa.table({"doc_id": pa.array([2], pa.int64()), "text": ["a b c"]}), "doc_id", "text")
    with pytest.raises(RuntimeError):
        interpolation._told(t, [], 3)
