"""The string-kernel machine: sound bounds, inserted characters, and scores against a plain computation."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from rankmerge.llm import common, toxicity

from test_llm import SCHEMA, corpus, naive_kernel


def spelled(w: toxicity.Words, i: int) -> str:
    return "".join(chr(c) for c in w.spell(np.array([i]))[0] if c)


def test_bounds_are_sound():
    r = random.Random(2)
    marks = ["idiot", "stupid", "numskull", "aabbaab", "xyz"]
    lands = toxicity.Landmarks(marks)
    texts = ["".join(r.choice("idotsupnmklabxyz é漢") for _ in range(400)), "idiot idddiiiot " + "aab" * 9, "q", ""]
    w = toxicity.words_of(texts)
    at = np.arange(len(w.start))
    bound = lands.bound(w, at)
    plain = np.array([[naive_kernel(spelled(w, i), m, 3, toxicity.DECAY) / naive_kernel(m, m, 3, toxicity.DECAY) for m in marks] for i in at])
    assert (bound >= plain - 1e-6).all()
    mark, value, many = lands._pairs(w, at)
    got = np.zeros_like(plain)
    got[np.repeat(at, many), mark] = value
    assert got == pytest.approx(np.where(plain >= toxicity.LEAST, np.minimum(plain, 1), 0), abs=1e-5)


@pytest.mark.parametrize("word", ["ixxdxxixxoxxt", "sxxtxxuxxpxxixxd", "idxxiot", "stuyyypid", "i.d!i?o-t", "IDI0OT"])
def test_inserted_characters_weaken_and_do_not_end_a_match(word):
    lands = toxicity.Landmarks(["idiot", "stupid"])
    assert lands.compare([f"a calm {word} day"]).max() >= toxicity.LEAST
    assert lands.compare(["a calm day by the sea"]).max() < 0.2


def test_scores_are_those_of_the_plain_machine(spark):
    common.ship(spark)
    r = random.Random(6)
    base = [x[1] for x in corpus(8, 100) if x[1]]
    rows = [(i, (r.choice(base)[:150] + (" " + r.choice(["numskull", "dimwit"]) if i % 3 == 0 else "")), int(i % 3 == 0)) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.train(df)
    marks = model.landmarks.strings
    own = [naive_kernel(m, m, 3, toxicity.DECAY) for m in marks]
    for text in [rows[0][1], rows[1][1], "what a dimxxwit", "num skull", "", None]:
        w = toxicity.words_of([text])
        best = np.zeros(len(marks))
        for i in range(len(w.start)):
            k = np.array([min(1.0, naive_kernel(spelled(w, i), m, 3, toxicity.DECAY) / o) for m, o in zip(marks, own)])
            best = np.maximum(best, np.where(k >= toxicity.LEAST, k, 0))
        margin = best @ model.landmarks.whiten @ model.weights[:-1] + model.weights[-1]
        assert model.score([text])[0] == pytest.approx(1 / (1 + np.exp(-(model.slope * margin + model.offset))), abs=1e-4)
    # two and three inserted characters weaken a match; it stays well above a text without one
    near, clean = model.score(["what a dimxxwit", "what a diyyymwit", "what a numsxkuxll"]), model.score(["what a calm day"])
    assert (near > clean + 0.25).all() and clean < 0.1


def test_odd_tables(spark):
    common.ship(spark)
    df = spark.createDataFrame([(1, "a numskull", "en", "x", 1), (1, "a numskull", "en", "x", 1), (None, None, None, None, None), (2, "", "en", "x", 0), (3, "calm", "en", "x", 4)], SCHEMA)
    df = df.withColumn("score", F.lit("clash")).withColumn("toxic", F.lit(9))
    labels = spark.createDataFrame([(1, 1), (1, 0), (3, 0), (None, 1), (9, 1), (2, None)], "doc_id long, toxic int")
    got = toxicity.score(df, toxicity.train(toxicity.labelled_texts(df, labels))).collect()
    assert sorted((x.doc_id or 0) for x in got) == [0, 1, 1, 2, 3] and all(0 <= x.score <= 1 for x in got)
    empty = spark.createDataFrame([], SCHEMA)
    assert toxicity.score(empty, toxicity.train(toxicity.labelled_texts(empty, labels))).count() == 0
