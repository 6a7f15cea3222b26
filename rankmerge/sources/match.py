"""Attribute matches: declared, by name, by values, by type; and their combination. Column profiles and key inference."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import jaccard, name_tokens
from ..model import MATCHES

SALTS = 64
FAMILIES = {"number": ("tinyint", "smallint", "int", "bigint", "float", "double", "decimal"), "text": ("string", "char", "varchar"), "time": ("timestamp", "date", "timestamp_ntz"), "flag": ("boolean",)}


def declared_matches(spark: SparkSession, pairs: list[tuple]) -> DataFrame:
    """Given by hand: scenario, left schema and attribute, right schema and attribute, both weights, matcher."""
    return spark.createDataFrame(pairs, MATCHES)


def binarize(matches: DataFrame, tau: float = 0.5) -> DataFrame:
    """0/1 weights."""
    one = lambda c: F.when(F.col(c) >= tau, 1.0).otherwise(0.0)
    return matches.withColumns({"w_lr": one("w_lr"), "w_rl": one("w_rl")})


def match_names(left: DataFrame, right: DataFrame, min_score: float = 0.0) -> DataFrame:
    """left_attr, right_attr, score: Jaccard likeness of name tokens. Pairs meet on a shared token, so others never do."""
    def tokens(df: DataFrame, side: str) -> DataFrame:
        return df.select(F.col("attr_id").alias(f"{side}_attr"), name_tokens(F.col("name")).alias(f"{side}_tokens"))

    a, b = tokens(left, "left"), tokens(right, "right")
    met = a.withColumn("t", F.explode("left_tokens")).join(b.withColumn("t", F.explode("right_tokens")), "t").drop("t").distinct()
    return met.select("left_attr", "right_attr", jaccard(F.col("left_tokens"), F.col("right_tokens")).alias("score")).where(F.col("score") > min_score)


def family(data_type):
    out = F.lit("other")
    for name, kinds in FAMILIES.items():
        out = F.when(F.regexp_extract(data_type, r"^([a-z_]+)", 1).isin(*kinds), name).otherwise(out)
    return out


def match_types(left: DataFrame, right: DataFrame) -> DataFrame:
    """Pairs whose types are of one family."""
    a = left.select(F.col("attr_id").alias("left_attr"), family(F.col("data_type")).alias("family"))
    return a.join(right.select(F.col("attr_id").alias("right_attr"), family(F.col("data_type")).alias("family")), "family").select("left_attr", "right_attr", F.lit(1.0).alias("score"))


def combine_matches(*parts: DataFrame, how: str = "max", weights: tuple[float, ...] | None = None) -> DataFrame:
    """One score from several matchers' (left_attr, right_attr, score): max, mean, or weighted; a missing score is 0."""
    n = len(parts)
    ws = weights or (1.0 / n,) * n
    every = None
    for p, w in zip(parts, ws, strict=True):
        q = p.select("left_attr", "right_attr", F.col("score").cast("double").alias("score"), F.lit(w).alias("w"))
        every = q if every is None else every.unionByName(q)
    agg = {"max": F.max("score"), "mean": F.sum("score") / n, "weighted": F.sum(F.col("score") * F.col("w"))}[how]
    return every.groupBy("left_attr", "right_attr").agg(agg.alias("score"))


def long_values(tables: dict[str, tuple[DataFrame, list[str]]]) -> DataFrame:
    """attr_id, value of the columns named, in one pass a table; only those columns are read."""
    out = None
    for name, (df, cols) in tables.items():
        pairs = F.explode(F.array(*[F.struct(F.lit(f"{name}.{c}").alias("attr_id"), F.col(c).cast("string").alias("value")) for c in cols]))
        part = df.select(*cols).select(pairs.alias("x")).select("x.*")
        out = part if out is None else out.unionByName(part)
    return out


def profile(tables: dict[str, tuple[DataFrame, list[str]]], approximate: bool = False) -> DataFrame:
    """attr_id, rows, nulls, distinct_values, least, greatest. Sketched distinct counts if approximate.

    Values are counted by 128 bits of hash, so that long texts are never shuffled; each different one is shuffled once, or a few
    kilobytes a column by sketches. Extremes are one row a table, without grouping, so nothing is sorted for them.
    """
    long = None
    ends = None
    for name, (df, cols) in tables.items():
        text = [F.col(c).cast("string") for c in cols]
        pairs = [F.struct(F.lit(f"{name}.{c}").alias("attr_id"), F.when(t.isNotNull(), F.xxhash64(t)).alias("h"), F.when(t.isNotNull(), F.xxhash64(t, F.lit(1))).alias("g")) for c, t in zip(cols, text, strict=True)]
        part = df.select(F.explode(F.array(*pairs)).alias("x")).select("x.*")
        edge = df.agg(*[F.struct(F.min(t).alias("least"), F.max(t).alias("greatest")).alias(f"c{i}") for i, t in enumerate(text)])
        edge = edge.select(F.explode(F.array(*[F.struct(F.lit(f"{name}.{c}").alias("attr_id"), F.col(f"c{i}.least").alias("least"), F.col(f"c{i}.greatest").alias("greatest")) for i, c in enumerate(cols)])).alias("x")).select("x.*")
        long, ends = (part, edge) if long is None else (long.unionByName(part), ends.unionByName(edge))
    distinct = F.approx_count_distinct("h") if approximate else F.count_distinct("h", "g")
    counts = long.groupBy("attr_id").agg(F.count("*").alias("rows"), F.count_if(F.col("h").isNull()).alias("nulls"), distinct.alias("distinct_values"))
    return ends.join(counts, "attr_id", "left").select("attr_id", F.coalesce("rows", F.lit(0).cast("long")).alias("rows"), F.coalesce("nulls", F.lit(0).cast("long")).alias("nulls"), F.coalesce("distinct_values", F.lit(0).cast("long")).alias("distinct_values"), "least", "greatest")


def value_containment(tables: dict[str, tuple[DataFrame, list[str]]]) -> DataFrame:
    """left_attr, right_attr, shared, containment: share of the left column's distinct values that the right one has.

    Values are made distinct by column first (partial aggregates), then each value is seen once with the set of its
    columns; pairs come from that set, whose size is the number of columns, never of rows.
    """
    one = long_values(tables).where("value is not null").distinct()
    sets = one.groupBy("value").agg(F.array_sort(F.collect_set("attr_id")).alias("attrs")).groupBy("attrs").agg(F.count("*").alias("n"))
    pairs = sets.select("n", "attrs", F.explode("attrs").alias("left_attr")).select("n", "left_attr", F.explode("attrs").alias("right_attr"))
    met = pairs.groupBy("left_attr", "right_attr").agg(F.sum("n").alias("shared"))
    size = met.where("left_attr = right_attr").select("left_attr", F.col("shared").alias("own"))
    return met.where("left_attr <> right_attr").join(size, "left_attr").select("left_attr", "right_attr", "shared", (F.col("shared") / F.col("own")).alias("containment"))


def bottom_k(tables: dict[str, tuple[DataFrame, list[str]]], k: int = 256) -> DataFrame:
    """attr_id, sketch: the k least value hashes of each column; sketches of parts merge to the whole's (merge_sketches).

    Hashes are dealt by column and salt, so each part keeps k at most before one task a column merges SALTS parts.
    """
    h = long_values(tables).where("value is not null").select("attr_id", F.xxhash64("value").alias("h"))
    order = Window.partitionBy("attr_id", "salt").orderBy("h")
    least = h.distinct().withColumn("salt", F.pmod("h", F.lit(SALTS))).withColumn("n", F.row_number().over(order)).where(F.col("n") <= k)
    return merge_sketches(least.groupBy("attr_id", "salt").agg(F.array_sort(F.collect_list("h")).alias("sketch")), k)


def merge_sketches(parts: DataFrame, k: int = 256) -> DataFrame:
    """attr_id, sketch of several sketches of one column."""
    every = F.array_sort(F.array_distinct(F.flatten(F.collect_list("sketch"))))
    return parts.groupBy("attr_id").agg(F.slice(every, 1, k).alias("sketch"))


def estimated_containment(sketches: DataFrame, k: int = 256) -> DataFrame:
    """left_attr, right_attr, containment of every two columns, from sketches alone.

    Of the k least hashes of both columns together, those of the left column are a sample of its values; the share of them that
    the right sketch has too is the estimate. Exact for columns of k values or fewer together.
    """
    a, b = (sketches.select(F.col("attr_id").alias(f"{s}_attr"), F.col("sketch").alias(s)) for s in ("left", "right"))
    # one row a column on either side: pairs of columns, never of values
    met = a.withColumn("one", F.lit(1)).join(b.withColumn("one", F.lit(1)), "one").where("left_attr <> right_attr")
    low = F.slice(F.array_sort(F.array_union("left", "right")), 1, k)
    own = F.array_intersect(low, F.col("left"))
    share = F.size(F.array_intersect(own, F.col("right"))) / F.size(own)
    return met.select("left_attr", "right_attr", F.when(F.size(own) > 0, share).otherwise(F.lit(0.0)).alias("containment"))


def infer_fks(tables: dict[str, tuple[DataFrame, list[str]]], keys: list[str], min_containment: float = 1.0, name_gate: bool = True) -> DataFrame:
    """left_attr, right_attr: columns whose values lie in a unique column named in `keys`, gated by the name's last part.

    Dense surrogate keys contain each other by chance; the gate asks that the names agree once the prefix is taken off.
    """
    found = value_containment(tables).where((F.col("containment") >= min_containment) & F.col("right_attr").isin(*keys))
    unique = profile(tables).where("rows = distinct_values").select(F.col("attr_id").alias("right_attr"))
    found = found.join(unique, "right_attr", "left_semi")
    if name_gate:
        bare = lambda c: F.regexp_replace(F.element_at(F.split(c, r"\."), -1), "^[a-z]{1,2}_", "")
        found = found.where((bare(F.col("left_attr")) == bare(F.col("right_attr"))))
    return found.select("left_attr", "right_attr")
