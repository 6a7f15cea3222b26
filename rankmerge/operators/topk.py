"""The k cheapest bit vectors.

A vector is the cheapest one with some bits flipped, at the sum of their deltas. Positions count bits by ascending delta. Flip
sets are ordered by (sum, positions in descending order), which is the order of (sum, mask); every enumerator keeps to it.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import UNIT
from .cost import flip_costs

ASSIGNMENTS = "scenario_id string, rank int, delta long, flips array<int>"


def iter_flips(deltas: Sequence[int]) -> Iterator[tuple[int, tuple[int, ...]]]:
    """Flip sets one by one, lazily, as (sum, positions in descending order), from deltas in ascending order.

    A set is a top position over a lower set that has been emitted already. Each top position m keeps a cursor in the list
    of emitted sets that fit below it, so the successor of (m, s) is found in constant time; emitting {m} opens m + 1.
    """
    yield 0, ()
    n = len(deltas)
    if not n:
        return
    # fits[m]: emitted sets whose positions are all below m, in order of emission
    fits: list[list[tuple[int, tuple[int, ...]]]] = [[(0, ())]]
    queue: list[tuple[int, tuple[int, ...], int]] = [(deltas[0], (0,), 0)]
    emitted: list[tuple[int, tuple[int, ...]]] = [(0, ())]
    while queue:
        total, flips, at = heapq.heappop(queue)
        yield total, flips
        top = flips[0]
        emitted.append((total, flips))
        for m in range(top + 1, len(fits)):
            fits[m].append((total, flips))
        if at + 1 < len(fits[top]):
            s, low = fits[top][at + 1]
            heapq.heappush(queue, (deltas[top] + s, (top, *low), at + 1))
        if at == 0 and top + 1 < n:
            fits.append([e for e in emitted if not e[1] or e[1][0] <= top])
            heapq.heappush(queue, (deltas[top + 1], (top + 1,), 0))


def topk_fold(costs: DataFrame, k: int) -> DataFrame:
    """All scenarios at once, one expression a row: the k best partial sums are kept while deltas are added one by one.

    Only the k - 1 lowest positions can matter. Fixed bits (column fixed, if there) cannot flip.
    """
    ranked = _movable(costs)
    order = ranked.where(F.col("pos") < F.lit(max(k - 1, 0))).groupBy("scenario_id").agg(F.array_sort(F.collect_list(F.struct("pos", "delta"))).alias("d"))
    every = costs.select("scenario_id").distinct().join(order, "scenario_id", "left")
    start = "array(named_struct('delta', 0L, 'flips', cast(array() as array<int>)))"
    grow = "transform(acc, a -> named_struct('delta', a.delta + x.delta, 'flips', concat(array(x.pos), a.flips)))"
    fold = F.expr(f"aggregate(coalesce(d, array()), {start}, (acc, x) -> slice(array_sort(concat(acc, {grow})), 1, {int(k)}))")
    return every.select("scenario_id", F.posexplode(fold).alias("rank", "f")).select("scenario_id", (F.col("rank") + 1).cast("int").alias("rank"), F.col("f.delta").alias("delta"), F.col("f.flips").alias("flips"))


def _movable(costs: DataFrame) -> DataFrame:
    free = costs.where("not fixed") if "fixed" in costs.columns else costs
    return flip_costs(free)


def topk_lazy(costs: DataFrame, k: int) -> DataFrame:
    """The lazy enumerator for each scenario on executors; for k too large to fold."""
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        out = []
        for rank, (total, flips) in zip(range(1, k + 1), iter_flips([int(x) for x in pdf["delta"] if x >= 0]), strict=False):
            out.append((pdf["scenario_id"].iloc[0], rank, total, list(flips)))
        return pd.DataFrame(out, columns=["scenario_id", "rank", "delta", "flips"])

    low = _movable(costs).where(F.col("pos") < max(k - 1, 0)).select("scenario_id", "pos", "delta")
    none = costs.select("scenario_id").distinct().select("scenario_id", F.lit(1 << 30).alias("pos"), F.lit(-1).cast("long").alias("delta"))
    return low.unionByName(none).groupBy("scenario_id").applyInPandas(run, ASSIGNMENTS)


def topk_relational(costs: DataFrame, k: int) -> DataFrame:
    """Candidates by joins: flip sets of at most log2(k) of the k - 1 lowest positions, then ranked."""
    low = _movable(costs).where(F.col("pos") < max(k - 1, 0)).select("scenario_id", "pos", "delta")
    level = costs.select("scenario_id").distinct().select("scenario_id", F.lit(0).cast("long").alias("sum"), F.array().cast("array<int>").alias("set"), F.lit(1 << 30).alias("least"))
    out = level
    for _ in range(max(k, 1).bit_length() - 1):
        level = level.join(low, "scenario_id").where(F.col("pos") < F.col("least")).select("scenario_id", (F.col("sum") + F.col("delta")).alias("sum"), F.concat("set", F.array("pos")).alias("set"), F.col("pos").alias("least"))
        out = out.unionByName(level)
    order = Window.partitionBy("scenario_id").orderBy("sum", "set")
    best = out.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select("scenario_id", F.col("rank").cast("int").alias("rank"), F.col("sum").alias("delta"), F.col("set").alias("flips"))


def topk_exhaustive(costs: DataFrame, k: int, most: int = 20) -> DataFrame:
    """The naive baseline: every vector, summed and ranked. Refuses more than `most` bits."""
    ranked = _movable(costs)
    n = ranked.groupBy("scenario_id").count().agg(F.max("count")).first()[0] or 0
    if n > most:
        raise ValueError(f"{n} bits: 2^{n} vectors are too many")
    spark = costs.sparkSession
    array = ranked.groupBy("scenario_id").agg(F.array_sort(F.collect_list(F.struct("pos", "delta"))).alias("d"))
    every = costs.select("scenario_id").distinct().join(array, "scenario_id", "left").withColumn("d", F.coalesce("d", F.array().cast("array<struct<pos:int,delta:bigint>>")))
    masks = every.withColumn("mask", F.explode(F.sequence(F.lit(0).cast("long"), F.shiftleft(F.lit(1).cast("long"), 0) * F.pow(F.lit(2), F.size("d")).cast("long") - 1)))
    on = F.filter("d", lambda x: F.getbit("mask", x["pos"]) == 1)
    flat = masks.select("scenario_id", "mask", F.aggregate(on, F.lit(0).cast("long"), lambda s, x: s + x["delta"]).alias("delta"), F.reverse(F.transform(on, lambda x: x["pos"])).alias("flips"))
    order = Window.partitionBy("scenario_id").orderBy("delta", "mask")
    return flat.withColumn("rank", F.row_number().over(order).cast("int")).where(F.col("rank") <= k).select("scenario_id", "rank", "delta", "flips")


def topk(costs: DataFrame, k: int) -> DataFrame:
    """Folds while k is moderate; enumerates lazily beyond."""
    return topk_fold(costs, k) if k <= 1024 else topk_lazy(costs, k)


def with_costs(assignments: DataFrame, costs: DataFrame) -> DataFrame:
    """Adds cost_units (sum of penalties) and cost (their mean over all bits, fixed ones too)."""
    side = F.when(F.col("fixed"), F.when(F.col("verdict"), F.col("c1")).otherwise(F.col("c0"))).otherwise(F.least("c0", "c1")) if "fixed" in costs.columns else F.least("c0", "c1")
    base = costs.groupBy("scenario_id").agg(F.sum(side).alias("base"), F.count("*").alias("n"))
    out = assignments.join(base, "scenario_id", "left").withColumn("cost_units", F.coalesce("base", F.lit(0)) + F.col("delta"))
    return out.withColumn("cost", F.coalesce(F.col("cost_units") / F.col("n") / UNIT, F.lit(0.0))).drop("base", "n")


def to_bits(assignments: DataFrame, costs: DataFrame) -> DataFrame:
    """scenario_id, rank, bit, used of every bit of every vector."""
    ranked = _movable(costs).select("scenario_id", "bit", "pos", "best")
    out = assignments.join(ranked, "scenario_id").select("scenario_id", "rank", "bit", (F.col("best") != F.array_contains("flips", F.col("pos"))).alias("used"))
    if "fixed" in costs.columns:
        fixed = costs.where("fixed").select("scenario_id", "bit", "verdict")
        out = out.unionByName(assignments.join(fixed, "scenario_id").select("scenario_id", "rank", "bit", F.col("verdict").alias("used")))
    return out
