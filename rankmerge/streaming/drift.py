"""Schema drift of a stream of records with varying keys, as batch tables and as Structured Streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _keys(df: DataFrame) -> DataFrame:
    return df.withColumn("key", F.explode(F.json_object_keys("props")))


def keys_by_day(events: DataFrame) -> DataFrame:
    """day, event_type, key, n: which keys the records of each type have on each day."""
    return _keys(events).groupBy(F.to_date("ts").alias("day"), "event_type", "key").agg(F.count("*").alias("n"))


def day_similarity(events: DataFrame) -> DataFrame:
    """event_type, day, coverage: how well each day's keys are covered by the day before's."""
    from pyspark.sql import Window

    sets = keys_by_day(events).groupBy("event_type", "day").agg(F.collect_set("key").alias("keys"))
    before = F.lag("keys").over(Window.partitionBy("event_type").orderBy("day"))
    return sets.withColumn("before", before).where("before is not null").select("event_type", "day", (F.size(F.array_intersect("keys", "before")) / F.size("keys")).alias("coverage"))


def session_counts(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, n: sessions of each user."""
    s = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("w.start").alias("start"), "n")


def version_at(events: DataFrame, versions: DataFrame) -> DataFrame:
    """As-of: the version (event_type, valid_from, version) that holds at each event, by one union and a window a type and day.

    Nothing is joined by range. Rows are ordered within a type's day only; the last version of all earlier days of the type is
    carried in from the table of versions, whose rows are few beside the events.
    """
    from pyspark.sql import Window

    e = events.select("event_type", F.col("ts").alias("at"), F.lit(1).alias("kind"), "event_id", F.lit(None).cast("string").alias("version"))
    v = versions.select("event_type", F.col("valid_from").alias("at"), F.lit(0).alias("kind"), F.lit(None).cast("long").alias("event_id"), "version")
    every = e.unionByName(v).withColumn("day", F.to_date("at"))
    w = Window.partitionBy("event_type", "day").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    own = every.withColumn("own", F.last("version", ignorenulls=True).over(w)).where("kind = 1")
    # days that have events or versions, each with the last version of the days before
    last = every.groupBy("event_type", "day").agg(F.max_by("version", F.when(F.col("kind") == 0, F.col("at"))).alias("latest"))
    before = Window.partitionBy("event_type").orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    carried = last.select("event_type", "day", F.last("latest", ignorenulls=True).over(before).alias("carried"))
    same = own.event_type.eqNullSafe(carried.event_type) & own.day.eqNullSafe(carried.day)
    return own.join(carried, same, "left").select("event_id", own.event_type, F.coalesce("own", "carried").alias("version"))


def stream_keys(spark: SparkSession, path: str, schema, window: str = "1 day", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """The same table as a stream: repeated events dropped within the watermark, late ones after it."""
    src = spark.readStream.schema(schema).parquet(path).withWatermark("ts", watermark)
    once = src.dropDuplicatesWithinWatermark(["event_id"])
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return _keys(once).groupBy(w.alias("w"), "event_type", "key").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "key", "n")


def run_available(stream: DataFrame, checkpoint: str, use: Callable[[DataFrame, int], None]) -> None:
    """Runs what is there through foreachBatch, and ends."""
    q = stream.writeStream.outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).foreachBatch(use).start()
    q.awaitTermination()
