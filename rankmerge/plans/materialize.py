"""Data of the sources under an integrated schema."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def union_merge(parts: list[tuple[str, DataFrame, dict[str, str]]]) -> DataFrame:
    """Merged concepts whose instances differ: rows of all, renamed to the merged attributes, with their provenance."""
    out = None
    for origin, df, names in parts:
        p = df.select(*[F.col(a).alias(b) for a, b in names.items()], F.lit(origin).alias("origin"))
        out = p if out is None else out.unionByName(p, allowMissingColumns=True)
    return out


def key_merge(left: DataFrame, right: DataFrame, key: tuple[str, str], pairs: dict[str, str], extra: dict[str, str] = {}) -> DataFrame:  # noqa: B006
    """Merged concepts that describe the same instances: aligned on their keys, matched attributes taken from the left first."""
    l = left.select(F.col(key[0]).alias("k"), *[F.col(a).alias(f"l_{a}") for a in pairs])
    r = right.select(F.col(key[1]).alias("k"), *[F.col(b).alias(f"r_{b}") for b in (*pairs.values(), *extra)])
    j = l.join(r, "k", "full_outer")
    return j.select("k", *[F.coalesce(f"l_{a}", f"r_{b}").alias(a) for a, b in pairs.items()], *[F.col(f"r_{b}").alias(n) for b, n in extra.items()])


def reference_split(df: DataFrame, shared: list[str], own: list[str], name: str) -> tuple[DataFrame, DataFrame]:
    """A reference: the shared attributes become rows of the referred concept, the rest keeps a key to them."""
    key: Column = F.sha2(F.to_json(F.struct(*shared), {"ignoreNullFields": "false"}), 256)
    return df.select(key.alias(f"{name}_id"), *shared).distinct(), df.select(*own, key.alias(f"{name}_id"))
