"""Column functions that users of the engine need beside Spark's own."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def kappa(alpha: float | Column | None, delta: Column) -> Column:
    """Depth penalty: alpha / (alpha + delta); no penalty without alpha."""
    if alpha is None:
        return F.lit(1.0)
    a = F.lit(float(alpha)) if not isinstance(alpha, Column) else alpha
    return a / (a + delta)


def register(spark: SparkSession) -> None:
    """kappa(alpha, delta) for SQL users."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION kappa(alpha DOUBLE, delta DOUBLE) RETURNS DOUBLE RETURN alpha / (alpha + delta)")


def name_tokens(name: Column) -> Column:
    """Lower-case tokens of an identifier."""
    return F.array_distinct(F.filter(F.split(F.lower(name), "[^a-z0-9]+"), lambda t: t != ""))


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, F.lit(0.0)).otherwise(F.size(F.array_intersect(a, b)) / union)


def cosine_distance(a: Column, b: Column) -> Column:
    """One minus the cosine, held to 0..1."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.least(F.lit(1.0), F.greatest(F.lit(0.0), 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))))
