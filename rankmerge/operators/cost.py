"""Penalties of bits, and costs of bit vectors."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import UNIT


def bit_costs(corr: DataFrame, theta0: Column | float = 1.0, theta1: Column | float = 1.0, cost: Callable[[DataFrame], tuple[Column, Column]] | None = None) -> DataFrame:
    """Adds c0 and c1, the penalties of leaving a bit out and of using it (units). Any additive per-bit cost may be given."""
    for t in (theta0, theta1):
        if not isinstance(t, Column) and not 0 <= t <= 1:
            raise ValueError("costs stay within 0 and 1 only for weights within 0 and 1")
    if cost is None:
        theta0, theta1 = (t if not isinstance(t, Column) else F.when((t >= 0) & (t <= 1), t).otherwise(F.raise_error(F.lit("costs stay within 0 and 1 only for weights within 0 and 1")).cast("double")) for t in (theta0, theta1))
        times = lambda t, x: x if not isinstance(t, Column) and t == 1 else F.floor(x * t).cast("long")
        c0, c1 = times(theta0, F.col("s_und")), times(theta1, F.lit(UNIT) - F.col("s_und"))
    else:
        c0, c1 = cost(corr)
    return corr.withColumn("c0", c0.cast("long")).withColumn("c1", c1.cast("long"))


def merge_or_reference(lambda_units: int, edge_units: int = 0) -> Callable[[DataFrame], tuple[Column, Column]]:
    """A refined cost: a pair that the threshold would merge pays by its weaker direction, one that it would link by a reference
    pays by its stronger direction and for the new reference. Left out, each pays what it would have kept."""

    def cost(corr: DataFrame) -> tuple[Column, Column]:
        weak, strong = F.least("s_lr", "s_rl"), F.greatest("s_lr", "s_rl")
        merge = weak >= F.lit(lambda_units)
        kept = F.when(merge, weak).otherwise(strong)
        return kept, F.least(F.lit(UNIT), F.lit(UNIT) - kept + F.when(merge, F.lit(0)).otherwise(F.lit(edge_units)))

    return cost


def flip_costs(costs: DataFrame) -> DataFrame:
    """Adds best (the bit of the cheapest vector; ties use the pair), delta (cost of flipping it) and pos (place by delta)."""
    order = Window.partitionBy("scenario_id").orderBy("delta", "bit")
    out = costs.withColumn("best", F.col("c1") <= F.col("c0")).withColumn("delta", F.abs(F.col("c1") - F.col("c0")))
    return out.withColumn("pos", (F.row_number().over(order) - 1).cast("int"))


def assignment_cost(bits: DataFrame, costs: DataFrame) -> DataFrame:
    """Cost of each vector: the mean penalty. bits: scenario_id, rank, bit, used."""
    paid = bits.join(costs.select("scenario_id", "bit", "c0", "c1"), ["scenario_id", "bit"])
    return paid.groupBy("scenario_id", "rank").agg((F.sum(F.when(F.col("used"), F.col("c1")).otherwise(F.col("c0"))) / F.count("*") / UNIT).alias("cost"))


def constrain(costs: DataFrame, constraints: DataFrame) -> DataFrame:
    """Fixes bits: a bit that must (not) be used keeps its penalty on that side and can no longer flip.

    constraints: scenario_id, bit, verdict. A bit with both verdicts raises an error when rows are made.
    """
    c = constraints.groupBy("scenario_id", "bit").agg(F.min("verdict").alias("verdict"), (F.count_distinct("verdict") > 1).alias("clash"))
    c = c.withColumn("verdict", F.when(F.col("clash"), F.raise_error(F.lit("a bit is both required and forbidden")).cast("boolean")).otherwise(F.col("verdict"))).drop("clash")
    joined = costs.join(c, ["scenario_id", "bit"], "left")
    return joined.withColumn("fixed", F.col("verdict").isNotNull())
