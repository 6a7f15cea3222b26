"""The threshold between merging and referencing: tuned from one ranking, or from bits that stay in use."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def used_bits(bits: DataFrame) -> DataFrame:
    return bits.where("used").select("scenario_id", "bit").distinct()


def tune_lambda(corr: DataFrame, bits: DataFrame) -> DataFrame:
    """scenario_id, lambda_units: the largest threshold at which every used pair passes in one direction at least."""
    used = corr.join(used_bits(bits), ["scenario_id", "bit"], "left_semi")
    return used.groupBy("scenario_id").agg(F.min(F.greatest("s_lr", "s_rl")).alias("lambda_units"))


def lambda_by_k(corr: DataFrame, bits: DataFrame) -> DataFrame:
    """The tuned threshold for every k up to the ranks given; it never rises with k."""
    by_rank = bits.where("used").join(corr.select("scenario_id", "bit", F.greatest("s_lr", "s_rl").alias("m")), ["scenario_id", "bit"]).groupBy("scenario_id", "rank").agg(F.min("m").alias("m"))
    order = Window.partitionBy("scenario_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return by_rank.select("scenario_id", "rank", F.min("m").over(order).alias("lambda_units"))


def bit_frequency(bits: DataFrame) -> DataFrame:
    """How often each bit is used: uses and frequency over the ranks given."""
    ranks = bits.groupBy("scenario_id").agg(F.max("rank").alias("k"))
    return bits.groupBy("scenario_id", "bit").agg(F.count_if("used").alias("uses")).join(ranks, "scenario_id").withColumn("frequency", F.col("uses") / F.col("k"))


def tune_lambda_stable(corr: DataFrame, bits: DataFrame, min_freq: float = 0.5) -> DataFrame:
    """The tuned threshold over bits used in at least min_freq of the ranks given."""
    stable = bit_frequency(bits).where(F.col("frequency") >= min_freq)
    return corr.join(stable.select("scenario_id", "bit"), ["scenario_id", "bit"], "left_semi").groupBy("scenario_id").agg(F.min(F.greatest("s_lr", "s_rl")).alias("lambda_units"))


def stability_curve(bits: DataFrame, grid: tuple[int, ...] = (1, *range(10, 101, 10))) -> DataFrame:
    """k, drift: mean absolute change of the frequency of used bits from one k of the grid to the next, over all scenarios."""
    uses = bits.groupBy("scenario_id", "bit").agg(*[F.count_if(F.col("used") & (F.col("rank") <= g)).alias(f"u{g}") for g in grid])
    each = uses.select("scenario_id", "bit", F.explode(F.array(*[F.struct(F.lit(g).alias("k"), F.col(f"u{g}").alias("uses"), (F.col(f"u{g}") / g).alias("frequency"), (F.col(f"u{p}") / p).alias("before")) for p, g in zip(grid, grid[1:], strict=False)])).alias("x")).select("x.*")
    return each.where((F.col("uses") > 0) | (F.col("before") > 0)).groupBy("k").agg(F.avg(F.abs(F.col("frequency") - F.col("before"))).alias("drift"))


def violations(corr: DataFrame, bits: DataFrame, lam: DataFrame) -> DataFrame:
    """Used pairs that a threshold leaves without any decision."""
    return used_bits(bits).join(corr, ["scenario_id", "bit"]).join(lam, "scenario_id").where(F.greatest("s_lr", "s_rl") < F.col("lambda_units"))
