"""Pruned search: whole results whatever is skipped, and blocks that are skipped where vectors allow it."""

import numpy as np
from pyspark.sql import functions as F

from rankmerge.llm import common, topk_search


def brute(vectors: dict, asked, k: int) -> list:
    whole = {i: np.floor(1024 * np.array(v, np.float32).astype(np.float64)).astype(np.int64) for i, v in vectors.items()}
    out = []
    for i in whole:
        if asked(i):
            best = sorted((-int(whole[i] @ whole[j]), j) for j in whole if j != i)[:k]
            out += [(i, r, j, -s) for r, (s, j) in enumerate(best, 1)]
    return sorted(out)


def test_blocks_are_skipped_where_vectors_cluster(spark):
    common.ship(spark)
    r = np.random.default_rng(4)
    centres = r.normal(size=(40, 16)) * 4
    vectors = {i: (centres[i % 40] + 0.05 * r.normal(size=16)).tolist() for i in range(4000)}
    df = spark.createDataFrame(list(vectors.items()), "vec_id long, embedding array<float>")
    asked = F.col("vec_id") % 100 == 0
    got = sorted(map(tuple, topk_search.top_k(df, asked, block=32, query_block=16, group_rows=500).collect()))
    assert got == brute(vectors, lambda i: i % 100 == 0, 10)
    assert topk_search.scored_share(df, asked, block=32, query_block=16, group_rows=500) < 0.2


def test_ties_repeats_and_odd_rows(spark):
    common.ship(spark)
    vectors = [(i, [float(i % 3), 1.0, -2.0]) for i in range(300)] + [(10, [0.5, 0.5, 0.5])] * 2 + [(None, [1.0, 1.0, 1.0]), (500, [1.0]), (501, []), (502, None)]
    df = spark.createDataFrame(vectors, "vec_id long, embedding array<double>").withColumn("g", F.lit("clash")).withColumn("b", F.lit(1))
    got = [tuple(x) for x in topk_search.top_k(df, F.col("vec_id") == 7, k=5, block=8, group_rows=50).collect()]
    # equal scores go to smaller ids
    assert sorted(got) == [(7, r, i, 2048 * 2048 + 1024 * 1024 + (1024 * (7 % 3)) * (1024 * 2)) for r, i in enumerate([2, 5, 8, 11, 14], 1)]
    both = topk_search.top_k(df, F.col("vec_id") == 10, k=3, block=8, group_rows=50)
    assert all(x.vec_id != 10 for x in both.collect()) and {x.rank for x in both.collect()} == {1, 2, 3}


def test_bounds_hold():
    r = np.random.default_rng(7)
    data = np.concatenate([r.integers(-2000, 2000, (300, 9)), r.integers(-5, 5, (100, 9)) + 1500])
    b = topk_search.Blocks(data, np.arange(len(data)), 16)
    q = r.integers(-3000, 3000, (20, 9))
    bound = topk_search.bounds(q, b.top, b.low, b.centre, b.radius)
    true = np.maximum.reduceat(q @ b.data.T, b.head, axis=1)
    assert (bound >= true).all()
