"""The pipeline's near-duplicate stage row by row, and its stages on odd tables."""

import time
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

import corpus_pipeline
from rankmerge.llm import common, wide_simhash

from test_llm import SCHEMA

LONG = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega " * 2


def kept(spark, rows):
    df = spark.createDataFrame(rows, SCHEMA).withColumn("mark", F.lit("clash")).withColumn("group", F.lit(7))
    out = corpus_pipeline.drop_near_duplicates(spark, df, "")
    assert out.columns == list(corpus_pipeline.COLUMNS)
    return sorted((x.doc_id if x.doc_id is not None else -1, x.text or "") for x in out.collect())


def test_rows_of_one_id_are_told_apart(spark):
    common.ship(spark)
    assert kept(spark, [(5, "one text", "en", "a", 8), (5, "another thing", "en", "a", 13), (7, "a third one", "en", "a", 11)]) == [(5, "another thing"), (5, "one text"), (7, "a third one")]
    # a copy under another id, and the same row three times: one stays
    rows = [(5, LONG, "en", "a", 1)] * 3 + [(4, LONG + " more", "en", "b", 1), (9, LONG.upper(), "de", "a", 1), (5, "other", "en", "a", 5)]
    assert kept(spark, rows) == [(4, LONG + " more"), (5, "other")]


def test_rows_without_an_id(spark):
    common.ship(spark)
    rows = [(None, LONG, None, None, None), (None, LONG, None, None, None), (None, "alone", None, None, None), (3, LONG + " x", None, None, None), (None, None, None, None, None), (8, "", None, None, None)]
    # an id goes before none; null and empty texts are alike
    assert kept(spark, rows) == [(-1, "alone"), (3, LONG + " x"), (8, "")]


def test_a_large_group_of_near_copies(spark):
    common.ship(spark)
    base = [f"word{k}" for k in range(200)]  # an inserted word costs 4 of 196 shingles and adds 5: similarities over 0.9
    rows = [(i, " ".join([*base[: i % 190], f"own{i}", *base[i % 190 :]]), "en", "a", 1) for i in range(1500)] + [(9000, "nothing like it at all, in any way", "en", "a", 1)]
    df = spark.createDataFrame(rows, SCHEMA)
    got = Counter(x.component_id for x in wide_simhash.similar_documents(df).collect())
    assert got == {0: 1500, 9000: 1}


def test_no_link_is_left_to_keys(spark):
    """F2: pairs that share no fuzzy key, or a key with many others, are found by their first shingles; 4 of 5 shingles are 0.8."""
    common.ship(spark)
    rows, want = [], {}
    for i in range(600):
        n = 8 + i % 6
        text = " ".join(["a line that all of them begin with"] * (i % 2) + [f"w{i}x{k}" for k in range(n)])
        rows += [(2 * i, text, "en", "a", 1), (2 * i + 1, text + f" end{i}", "en", "a", 1)]
        want |= {2 * i: 2 * i, 2 * i + 1: 2 * i}
    got = {x.doc_id: x.component_id for x in wide_simhash.similar_documents(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == want


def test_whole_sets_go_only_where_parities_allow(spark, monkeypatch):
    """F1: pairs that share a first shingle and are far below 0.8 sent all their shingles; parities tell them apart before."""
    common.ship(spark)
    made = []
    monkeypatch.setattr(wide_simhash, "stored", lambda df, name: made.append((name, common.stored(df, name))) or made[-1][1])
    rows = [(i, " ".join([*[f"u{k}" for k in range(60)], *[f"w{i}x{k}" for k in range(20)]]), "en", "a", 1) for i in range(6)]  # 56 shingles of 96
    rows += [(10, " ".join(f"v{k}" for k in range(40)), "en", "a", 1), (11, " ".join(f"v{k}" for k in range(43)), "en", "a", 1)]
    got = {x.doc_id: x.component_id for x in wide_simhash.similar_documents(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == {i: i for i in range(6)} | {10: 10, 11: 10}
    assert [df.count() for name, df in made if name == "sharing"] == [0] and [df.count() for name, df in made if name == "sets"][-1] == 0


def test_shared_shingles_come_last(spark):
    """a line that 3 texts of a batch have was among the first shingles, so that all its holders met in the second pass."""
    common.ship(spark)
    line = "one two three four five six seven eight nine ten eleven twelve"
    texts = [f"{line} " + " ".join(f"w{i}x{k}" for k in range(40)) for i in range(3)]
    copies = [" ".join(f"copied{k}" for k in range(40))] * 5  # one class: not frequent
    docs = spark.createDataFrame(list(enumerate(texts + copies)), "doc_id long, text string").coalesce(1)
    rank = wide_simhash._ranks(wide_simhash._classes(docs, "doc_id", "text", (), 5))
    assert sorted(rank[rank > 0].tolist()) == [3] * 8  # 12 words, 8 shingles
    firsts = docs.select("text").mapInArrow(wide_simhash._first(rank, 5, "text", (4, 5)), "cls long, keys binary").dropDuplicates(["cls"]).collect()
    k = wide_simhash.KEY_BYTES
    held = Counter(bytes(r["keys"][i : i + k]) for r in firsts for i in range(0, len(r["keys"]), k))
    assert len(firsts) == 4 and set(held.values()) == {1}


def test_chance_meetings_are_told_apart_by_check_bits():
    """of unrelated fingerprints that share a key, 11 % went on as candidates."""
    rng = np.random.default_rng(3)
    _, _, bits = wide_simhash.ring_keys(rng.integers(0, 2**63, (4000, wide_simhash.WORDS)).astype(np.uint64), 2)
    x, y = rng.permutation(bits), rng.permutation(bits)
    n = np.full(len(x), 100)
    assert wide_simhash._alike(n, n, x, y, (4, 5)).mean() < 0.01
    near = x ^ (np.uint64(1) << rng.integers(0, 64, (9, len(x))).astype(np.uint64)).sum(axis=0, dtype=np.uint64)
    assert wide_simhash._alike(n, n, x, near, (4, 5)).mean() > 0.99  # about as many as a similarity of 0.8 gives


def test_parities_never_tell_more_than_the_difference():
    rng = np.random.default_rng(5)
    for _ in range(300):
        n, shared = int(rng.integers(1, 400)), int(rng.integers(0, 400))
        every = rng.permutation(rng.integers(0, 2**63, n + shared + 40).astype(np.uint64))
        x, y = every[: n + shared], np.concatenate([every[n : n + shared], every[n + shared : n + shared + 1 + n // 9]])
        u, v = wide_simhash.parities(np.concatenate([x, y]), np.array([0, len(x), len(x) + len(y)]))
        both = len(np.intersect1d(x, y))
        assert wide_simhash.apart(u, v) == wide_simhash.apart(v, u) <= len(x) + len(y) - 2 * both
        assert wide_simhash.apart(u, u) == 0


def test_shuffle_files_go_with_the_write(spark):
    """they stayed until the driver happened to collect its garbage."""
    common.ship(spark)
    disk = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    own = lambda: {str(x) for x in disk.getAllBlocks().mkString("\n").split("\n") if x.startswith("shuffle_")}
    before = own()
    df = common.stored(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "clean")
    for _ in range(50):  # the files go in the background
        if own() <= before:
            break
        time.sleep(0.1)
    assert own() <= before and df.count() == 7 and spark.conf.get(common.CLEANUP, None) is None


def test_arrow_batches_are_small(spark):
    """a batch of whole texts was 30 MB and more, in the JVM and in a worker."""
    before = spark.conf.get(corpus_pipeline.BATCH_BYTES)

    def rows(parts):
        for p in parts:
            yield pa.record_batch({"id": pa.array([p.num_rows], pa.int64())})

    docs = spark.range(0, 9000, 1, 1).selectExpr("id", "repeat('x', 4000) text")
    try:
        corpus_pipeline.arrow_batches(spark, corpus_pipeline.BATCH)
        many = [x.id for x in docs.mapInArrow(rows, "id long").collect()]
        assert sum(many) == 9000 and max(many) <= 3000
        corpus_pipeline.arrow_batches(spark)
        assert spark.conf.get(corpus_pipeline.BATCH_BYTES) == before
        for own in ("1m", "-1"):  # a lower limit holds, none does not
            spark.conf.set(corpus_pipeline.OWN_BYTES, own)
            corpus_pipeline.arrow_batches(spark, corpus_pipeline.BATCH)
            assert spark.conf.get(corpus_pipeline.BATCH_BYTES) == {"1m": "1m"}.get(own, str(corpus_pipeline.BATCH))
    finally:
        spark.conf.unset(corpus_pipeline.OWN_BYTES)
        spark.conf.set(corpus_pipeline.BATCH_BYTES, before)


def test_empty_tables(spark):
    common.ship(spark)
    empty = spark.createDataFrame([], SCHEMA)
    assert kept(spark, []) == []
    assert corpus_pipeline.drop_repeated_passages(spark, empty, "").count() == 0 and corpus_pipeline.mix(spark, empty, "").count() == 0
    assert corpus_pipeline.tokens(spark, empty, "").count() == 0


def test_stored_tables_go(spark, tmp_path):
    mark = common.written()
    df = common.stored(spark.range(3), "gone")
    assert df.count() == 3 and common.written() == mark + 1
    path = common._WRITTEN[-1]
    common.forget(spark, mark)
    import os

    assert common.written() == mark and not os.path.exists(path)
