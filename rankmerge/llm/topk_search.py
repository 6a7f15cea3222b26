"""Exact top-k inner products by block-at-a-time pruning.

A component that is above or below zero is a term; vectors are stored in blocks with the greatest and least value of each
component. For each query, blocks are ordered by the sum over the query's terms of weight times the block's extreme in the
sign's direction, an upper bound of any score in the block; the block's centre and radius give another, and the lesser counts.
Blocks are scored whole, through their rows (the forward index), until the next bound falls below the query's kth score so
far; only then is the rest skipped, so the result is exact.

1. Rows are put in groups of likeness (by the nearest of a few pivots, large ones split by hash) and stored as blocks.
2. Summaries of blocks (a few rows' size each) meet the queries; each query's best block is scored, which gives every query one
   threshold, a lower bound of its kth score, that all tasks share.
3. Summaries meet the queries again: a group goes to a block of queries only if a bound of it reaches a query's threshold.
4. There it is scored block by block; each group keeps a query's k best, and these are merged by score and id.

Cases: vectors that are null, or hold a null or non-finite component, take no part, neither do vectors of another length
than the vector of the least id; empty tables give no rows; ties go to the smaller id; equal vectors and ids are separate
rows; a query's own row is left out by id; components must keep products below 2**63. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, stored

SCALE, K, BLOCK, QUERY_BLOCK, GROUP_ROWS, PIVOTS = 1024, 10, 128, 2048, 32_768, 64
#: Groups whose summaries one task compares with a block of queries.
SUMMARIES = 64
LOWEST, LAST = np.iinfo(np.int64).min, np.iinfo(np.int64).max


def whole_components(vector: Column, scale: int = SCALE) -> Column:
    """floor(scale * x) of each component, null for a vector that takes no part."""
    good = vector.isNotNull() & (F.size(vector) > 0) & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return F.when(good, F.transform(vector, lambda x: F.floor(x.cast("double") * scale).cast("long")))


class Blocks:
    """A group's rows in blocks of likeness, with their extremes, centres and radii."""

    def __init__(self, data: np.ndarray, ids: np.ndarray, block: int):
        pivots = data[:: max(1, len(data) // 32)][:32].astype(np.float64)
        near = np.argmax(data.astype(np.float64) @ pivots.T, axis=1) if len(data) else np.zeros(0, np.int64)
        order = np.lexsort((ids, near))
        self.data, self.ids, self.head = data[order], ids[order], np.arange(0, len(data), block)
        self.top, self.low = (f.reduceat(self.data, self.head) for f in (np.maximum, np.minimum))
        size = np.diff(np.append(self.head, len(data)))
        self.centre = np.add.reduceat(self.data.astype(np.float64), self.head) / size[:, None]
        away = np.sqrt(((self.data - np.repeat(self.centre, size, axis=0)) ** 2).sum(axis=1))
        self.radius = np.maximum.reduceat(away, self.head)


def bounds(query: np.ndarray, top: np.ndarray, low: np.ndarray, centre: np.ndarray, radius: np.ndarray) -> np.ndarray:
    """Queries x blocks: whole numbers that no score of the block is above."""
    extreme = np.maximum(query, 0) @ top.T + np.minimum(query, 0) @ low.T
    q = query.astype(np.float64)
    ball = q @ centre.T + np.sqrt((q * q).sum(axis=1))[:, None] * radius[None, :]
    slack = 1 + 1e-9 * (np.abs(q) @ np.abs(centre).T + np.sqrt((q * q).sum(axis=1))[:, None] * radius[None, :])
    return np.minimum(extreme, np.where(ball + slack < 2.0**62, np.ceil(ball + slack), 2.0**62).astype(np.int64))


def products(query: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Integer products; in doubles where they are exact below 2**53."""
    exact = float(np.abs(query).max(initial=0)) * float(np.abs(data).max(initial=0)) * data.shape[1] < 2.0**53
    return (query.astype(np.float64) @ data.astype(np.float64).T).astype(np.int64) if exact else query @ data.T


def _best(query: np.ndarray, query_id: np.ndarray, floor: np.ndarray, blocks: Blocks, k: int):
    """Top k of each query among a group's rows that may reach its floor, and how many (query, block) pairs were scored."""
    bound = bounds(query, blocks.top, blocks.low, blocks.centre, blocks.radius)
    visit = np.argsort(-bound, axis=1, kind="stable")
    count, head, scored = len(query), blocks.head, 0
    score, found = np.full((count, k), LOWEST), np.full((count, k), LAST)
    active = np.arange(count)
    for step in range(len(head)):
        mine = visit[active, step]
        on = bound[active, mine] >= np.maximum(score[active, k - 1], floor[active])
        active, mine = active[on], mine[on]
        if not len(active):
            break
        scored += len(active)
        for b in np.unique(mine):
            who = active[mine == b]
            lo, hi = head[b], head[b] + len(blocks.ids[head[b] :]) if b == len(head) - 1 else head[b + 1]
            s = products(query[who], blocks.data[lo:hi])
            own = np.broadcast_to(blocks.ids[lo:hi], s.shape)
            ok = own != query_id[who][:, None]
            s_all = np.concatenate([score[who], np.where(ok, s, LOWEST)], axis=1)
            i_all = np.concatenate([found[who], np.where(ok, own, LAST)], axis=1)
            pick = np.lexsort((i_all, -np.maximum(s_all, -LAST)))[:, :k]
            score[who], found[who] = np.take_along_axis(s_all, pick, 1), np.take_along_axis(i_all, pick, 1)
    rows, place = np.nonzero(score > LOWEST)
    return query_id[rows], found[rows, place], score[rows, place], scored


def _matrix(t: pa.Table | pa.RecordBatch, width: int) -> tuple[np.ndarray, np.ndarray]:
    t = t.combine_chunks() if isinstance(t, pa.Table) else t
    v = t.column("v")
    v = v.combine_chunks() if isinstance(v, pa.ChunkedArray) else v
    i = t.column("id")
    i = i.combine_chunks() if isinstance(i, pa.ChunkedArray) else i
    return np.asarray(v.flatten()).astype(np.int64).reshape(-1, width), np.asarray(i).astype(np.int64)


def _search(vectors: DataFrame, is_query: Column, id_col: str, vector_col: str, k: int, scale: int, block: int, query_block: int, group_rows: int):
    """Runs the search; (results by group: query_id, vec_id, score), (counts by group: scored, possible), or None without queries."""
    spark = vectors.sparkSession
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), whole_components(F.col(vector_col), scale).alias("v"), F.coalesce(is_query, F.lit(False)).alias("q")).where("v is not null and id is not null")
    size, queries, width = rows.agg(F.count("*"), F.count_if("q"), F.min_by(F.size("v"), "id")).first()
    if not queries:
        return None
    rows = rows.where(F.size("v") == width)
    parts = partitions(spark)
    each = min(group_rows, max(8 * block, -(-size // parts)))
    pivots = np.array([r.v for r in rows.orderBy(F.xxhash64("id"), "id", "v").limit(PIVOTS).collect()], np.float64)

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for p in batches:
            data, ids = _matrix(p, width)
            yield pa.record_batch({"id": pa.array(ids), "v": p.column("v"), "pivot": pa.array(np.argmax(data @ pivots.T, axis=1).astype(np.int64))})

    placed = rows.select("id", "v").mapInArrow(nearest, "id long, v array<long>, pivot long")
    split = spark.createDataFrame([(r.pivot, -(-r.n // each)) for r in placed.groupBy("pivot").agg(F.count("*").alias("n")).collect()], "pivot long, parts long")
    grouped = placed.join(split, "pivot").select("id", "v", (F.col("pivot") + len(pivots) * F.pmod(F.xxhash64("id", "v"), F.col("parts"))).alias("g"))

    def built(t: pa.Table) -> pa.Table:
        data, ids = _matrix(t, width)
        b = Blocks(data, ids, block)
        flat = [x.tobytes() for x in (b.data, b.ids, b.top, b.low, b.centre, b.radius)]
        return pa.table({"g": t.column("g")[:1], **{c: pa.array([x], pa.binary()) for c, x in zip(("data", "ids", "top", "low", "centre", "radius"), flat, strict=True)}})

    blob = "data binary, ids binary, top binary, low binary, centre binary, radius binary"
    groups = stored(grouped.repartition(max(parts, -(-size // group_rows)), "g").groupBy("g").applyInArrow(built, f"g long, {blob}"), "blocks")
    n_groups, n_asked = groups.count(), max(1, -(-queries // query_block))
    chunks = max(1, -(-n_groups // SUMMARIES))
    asked = stored(rows.where("q").select("id", "v", F.pmod(F.xxhash64("id"), F.lit(n_asked)).cast("long").alias("b")), "asked")
    whole = lambda x, kind, w=width: np.frombuffer(x, kind).reshape(-1, w)

    def summaries(t: pa.Table) -> tuple[list[int], tuple, np.ndarray]:
        each = [(g, whole(a, np.int64), whole(b, np.int64), whole(c, np.float64), np.frombuffer(r, np.float64)) for g, a, b, c, r in zip(*(t.column(c).to_pylist() for c in ("g", "top", "low", "centre", "radius")), strict=True)]
        of = np.repeat([e[0] for e in each], [len(e[1]) for e in each])
        place = np.concatenate([np.arange(len(e[1])) for e in each])
        return of, place, tuple(np.concatenate([e[i] for e in each]) for i in (1, 2, 3, 4))

    def best_block(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.table({c: pa.array([], pa.int64()) for c in ("id", "bound", "g", "place")})
        query, ids = _matrix(left, width)
        of, place, parts = summaries(right)
        bound = bounds(query, *parts)
        at = np.argmax(bound, axis=1)
        return pa.table({"id": ids, "bound": bound[np.arange(len(ids)), at], "g": of[at], "place": place[at]})

    brief = groups.select("g", "top", "low", "centre", "radius", F.pmod(F.xxhash64("g"), F.lit(chunks)).cast("long").alias("s"))
    every_b = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_asked - 1).cast("long")))
    every_s = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(chunks - 1).cast("long")))
    met = brief.withColumn("b", every_b)
    seed = asked.withColumn("s", every_s).groupBy("b", "s").cogroup(met.groupBy("b", "s")).applyInArrow(best_block, "id long, bound long, g long, place long")
    seed = seed.groupBy("id").agg(F.max_by(F.struct("g", "place"), F.struct("bound", "g", "place")).alias("x")).select("id", "x.g", "x.place")

    def threshold(left: pa.Table, right: pa.Table) -> pa.Table:
        out = {"id": pa.array([], pa.int64()), "floor": pa.array([], pa.int64())}
        if not left.num_rows or not right.num_rows:
            return pa.table(out)
        query, ids = _matrix(left, width)
        data, own = whole(right.column("data")[0].as_py(), np.int64), np.frombuffer(right.column("ids")[0].as_py(), np.int64)
        place, floors = np.asarray(left.column("place").combine_chunks()), np.full(len(ids), LOWEST)
        for b in np.unique(place):
            who = np.flatnonzero(place == b)
            s = products(query[who], data[b * block : (b + 1) * block])
            s = np.where(own[None, b * block : (b + 1) * block] != ids[who][:, None], s, LOWEST)
            if s.shape[1] >= k:
                floors[who] = np.partition(s, s.shape[1] - k, axis=1)[:, s.shape[1] - k]
        return pa.table({"id": ids, "floor": floors})

    seeded = asked.select("id", "v").join(seed, "id")
    floors = seeded.groupBy("g").cogroup(groups.select("g", "data", "ids").groupBy("g")).applyInArrow(threshold, "id long, floor long")
    # rows of one id share the lower of their thresholds
    floors = floors.groupBy("id").agg(F.min("floor").alias("floor"))
    asked = stored(asked.join(floors, "id", "left").select("id", "v", "b", F.coalesce("floor", F.lit(int(LOWEST))).alias("floor")), "asked")

    def reached(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.table({c: pa.array([], pa.int64()) for c in ("b", "g")})
        query, _ = _matrix(left, width)
        of, _, parts = summaries(right)
        hit = (bounds(query, *parts) >= np.asarray(left.column("floor").combine_chunks())[:, None]).any(axis=0)
        names = np.unique(of[hit])
        return pa.table({"b": np.full(len(names), left.column("b")[0].as_py()), "g": names.astype(np.int64)})

    pairs = stored(asked.withColumn("s", every_s).groupBy("b", "s").cogroup(met.groupBy("b", "s")).applyInArrow(reached, "b long, g long"), "reached")

    def scored(left: pa.Table, right: pa.Table) -> pa.Table:
        out = {c: [np.zeros(0, np.int64)] for c in ("query_id", "vec_id", "score")}
        done = possible = 0
        if left.num_rows and right.num_rows:
            query, ids = _matrix(left, width)
            floor = np.asarray(left.column("floor").combine_chunks())
            blocks = object.__new__(Blocks)
            row = {c: right.column(c)[0].as_py() for c in ("data", "ids", "top", "low", "centre", "radius")}
            blocks.data, blocks.top, blocks.low = (whole(row[c], np.int64) for c in ("data", "top", "low"))
            blocks.centre, blocks.radius = whole(row["centre"], np.float64), np.frombuffer(row["radius"], np.float64)
            blocks.ids = np.frombuffer(row["ids"], np.int64)
            blocks.head = np.arange(0, len(blocks.ids), block)
            *found, done = _best(query, ids, floor, blocks, k)
            possible = len(ids) * len(blocks.head)
            out = dict(zip(out, ([x] for x in found), strict=True))
        names = {c: np.concatenate([*x, [0]]) for c, x in out.items()}
        # the last row counts
        n = len(names["score"])
        names["query_id"][-1], names["vec_id"][-1] = done, possible
        return pa.table({**names, "kind": np.append(np.zeros(n - 1, np.int32), np.int32(1))})

    left = asked.join(pairs, "b").select("id", "v", "floor", "b", "g")
    right = groups.join(pairs, "g").select("b", "g", "data", "ids", "top", "low", "centre", "radius")
    out = left.groupBy("b", "g").cogroup(right.groupBy("b", "g")).applyInArrow(scored, "query_id long, vec_id long, score long, kind int")
    total = asked.count(), groups.select(F.sum(F.octet_length("radius")).cast("long")).first()[0] // 8
    return out, total[0] * total[1]


def top_k(vectors: DataFrame, is_query: Column, id_col: str = "vec_id", vector_col: str = "embedding", k: int = K, scale: int = SCALE, block: int = BLOCK, query_block: int = QUERY_BLOCK, group_rows: int = GROUP_ROWS) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k highest integer inner products with other rows."""
    got = _search(vectors, is_query, id_col, vector_col, k, scale, block, query_block, group_rows)
    if got is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = got[0].where("kind = 0").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def scored_share(vectors: DataFrame, is_query: Column, id_col: str = "vec_id", vector_col: str = "embedding", k: int = K, scale: int = SCALE, block: int = BLOCK, query_block: int = QUERY_BLOCK, group_rows: int = GROUP_ROWS) -> float:
    """The share of (query, block) pairs that the search scores: 1 is a full scan."""
    got = _search(vectors, is_query, id_col, vector_col, k, scale, block, query_block, group_rows)
    return float(got[0].where("kind = 1").agg(F.sum("query_id")).first()[0] or 0) / max(1, got[1]) if got else 0.0


def inner_products(vectors: DataFrame, is_query: Column, id_col: str = "vec_id", vector_col: str = "embedding", k: int = K, scale: int = SCALE) -> Iterator[tuple]:
    """Brute force on the driver, for tests of small tables."""
    rows = [(r[0], np.array(r[1], np.int64), r[2]) for r in vectors.select(F.col(id_col), whole_components(F.col(vector_col), scale), is_query).collect() if r[0] is not None and r[1] is not None]
    for i, v, asked in rows:
        if asked:
            for rank, (s, j) in enumerate(sorted((-int(v @ w), j) for j, w, _ in rows if j != i)[:k], 1):
                yield i, rank, j, -s
