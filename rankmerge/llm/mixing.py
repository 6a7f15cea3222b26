"""Mixing sources to target weights by hash-threshold histograms, without sorting.

Every document has a fixed uniform hash. A source with a target below its size takes the documents whose hash lies under a
threshold; one with a target above takes every document whole a number of times and once more under a threshold. Thresholds
come from histograms: tokens are summed by source and hash bucket, the bucket where the running sum crosses the budget is
the boundary, and only that bucket is summed again, more finely, until it holds a single hash. Each level's histogram has
a bounded number of cells a source; nothing is sorted, and the last pass is a filter.

Larger targets only raise thresholds, so the mixes of growing targets are nested.

Cases: a null text has size 0; a null source is a source of its own, ordered last; size-0 documents are taken 0 times;
rows with equal id and text share a hash and so their fate; an empty table gives an empty mix; a source of size 0 has
target 0. Results depend on the rows alone, not on their order or partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stored

WEIGHTS = (1, 2, 3)
BITS = 48
LEVEL_BITS = 12
CAP = 3


def word_count(text: Column) -> Column:
    """Words `[^\\x20\\x09-\\x0D]+` of a text: places where a word starts."""
    return F.when(text.isNull(), F.lit(0)).otherwise(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+"))).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...], total: float | None = None, cap: float = CAP) -> DataFrame:
    """s, size and target: shares in proportion to weights, none above cap times its size; what is cut off is shared again.

    Sources in the order of size by weight are cut off first. After the first i of them the others' common level is what is left
    by the weight that is left; the first source that the level does not cut off sets it. One row a source passes one task.
    """
    order = Window.orderBy(F.col("s").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    rows = sizes.withColumn("w", weight)
    fill = Window.orderBy(F.col("size") / F.col("w"), F.col("s").asc_nulls_last())
    every, before = Window.partitionBy(), fill.rowsBetween(Window.unboundedPreceding, -1)
    whole = F.lit(float(total)) if total is not None else F.sum("size").over(every)
    left = whole - F.coalesce(F.sum(F.col("size") * F.lit(float(cap))).over(before), F.lit(0.0))
    open_ = F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0.0))
    rows = rows.withColumns({"level": left / open_, "i": F.row_number().over(fill)})
    fits = F.col("level") * F.col("w") <= F.col("size") * F.lit(float(cap))
    rows = rows.withColumn("common", F.min_by("level", F.when(fits, F.col("i"))).over(every))
    return rows.select("s", "size", F.least(F.col("size") * F.lit(float(cap)), F.coalesce(F.col("common"), F.lit(float("inf"))) * F.col("w")).alias("target"))


def hash_of(id_col: str, text_col: str) -> Column:
    """A uniform hash of BITS bits from the id and the text's length, the same in other SQL engines."""
    key = F.concat_ws("|", F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.coalesce(F.length(text_col), F.lit(0)).cast("string"))
    return F.conv(F.substring(F.md5(key), 1, BITS // 4), 16, 10).cast("long")


def mix_sources(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[float, ...] = WEIGHTS, total: float | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """id, source, carried columns, size, source_size, target, copies (times a document is taken, with taken = copies * size).

    Nothing comes to the driver: sizes, targets and boundaries are tables of one row a source, joined as their size allows.
    """
    base = docs.select(F.col(id_col), *[F.col(c) for c in dict.fromkeys((source_col, *carry)) if c != id_col], word_count(F.col(text_col)).alias("__size"), hash_of(id_col, text_col).alias("__hash"))
    if not carry:
        base = stored(base, "mix")
    narrow = base.select(F.col(source_col).alias("s"), F.col("__size").alias("n"), F.col("__hash").alias("h"))
    if carry:
        narrow = stored(narrow, "mix")
    # first level: one histogram gives sizes and boundary buckets
    shift = BITS - LEVEL_BITS
    cells = stored(narrow.groupBy("s", F.shiftright("h", shift).alias("b")).agg(F.sum("n").alias("n")), "cells")
    plan = targets(cells.groupBy("s").agg(F.sum("n").alias("size")), weights, total)
    whole = F.when(F.col("size") > 0, F.floor(F.col("target") / F.col("size"))).otherwise(F.lit(0)).cast("int")
    plan = plan.withColumn("whole", whole).withColumn("budget", F.col("target") - F.col("whole") * F.col("size"))
    plan = stored(plan.withColumns({"low": F.lit(0).cast("long"), "limit": F.lit(None).cast("long")}), "plan")
    up_to = Window.partitionBy("s").orderBy("b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    while True:
        # the bucket where a source's running sum passes its budget; a histogram has 2 ** LEVEL_BITS cells a source at most
        open_ = plan.where("limit is null").select(F.col("s").alias("e"), "budget")
        runs = cells.join(open_, F.col("s").eqNullSafe(F.col("e"))).withColumn("run", F.sum("n").over(up_to)).where("run > budget")
        edge = runs.groupBy("s").agg(F.min_by(F.struct("b", (F.col("run") - F.col("n")).alias("before"), "n"), "b").alias("x")).select("s", "x.*")
        met = plan.alias("p").join(edge.withColumnRenamed("s", "e"), F.col("p.s").eqNullSafe(F.col("e")), "left")
        still = F.col("limit").isNull()
        low = F.when(still & F.col("b").isNotNull(), F.col("low") + F.shiftleft(F.col("b"), shift)).otherwise(F.col("low"))
        budget = F.when(still & F.col("b").isNotNull(), F.col("budget") - F.col("before")).otherwise(F.col("budget"))
        limit = F.when(still & F.col("b").isNull(), F.col("low") + F.lit(1 << (shift + LEVEL_BITS))).otherwise(F.col("limit"))
        if shift == 0:  # a single hash: taken if that comes nearer to the budget
            limit = F.when(still & F.col("b").isNotNull(), low + (budget > F.col("n") / 2).cast("long")).otherwise(limit)
        plan = stored(met.select("s", "size", "target", "whole", budget.alias("budget"), low.alias("low"), limit.alias("limit")), "plan")
        if shift == 0:
            break
        shift -= LEVEL_BITS
        inside = narrow.join(plan.where("limit is null").select(F.col("s").alias("e"), "low"), F.col("s").eqNullSafe(F.col("e"))).where((F.col("h") >= F.col("low")) & (F.col("h") < F.col("low") + F.lit(1 << (shift + LEVEL_BITS))))
        cells = inside.groupBy("s", F.shiftright(F.col("h") - F.col("low"), shift).alias("b")).agg(F.sum("n").alias("n"))
    plan = plan.select(F.col("s").alias("__s"), F.col("size").alias("source_size"), "target", F.col("whole").alias("__whole"), F.col("limit").alias("__limit"))
    out = base.join(plan, F.col(source_col).eqNullSafe(F.col("__s")))
    copies = F.when(F.col("__size") == 0, F.lit(0)).otherwise(F.col("__whole") + (F.col("__hash") < F.col("__limit")).cast("int"))
    return out.select(id_col, *[c for c in dict.fromkeys((source_col, *carry)) if c != id_col], F.col("__size").alias("size"), "source_size", "target", copies.alias("copies"), (copies * F.col("__size")).cast("long").alias("taken"))
