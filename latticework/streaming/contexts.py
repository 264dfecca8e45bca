"""Contexts and lattices over streams of events."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.concepts import insert_objects


def event_mask(kinds: list[str], col: str = "event_type") -> Column:
    n = len(kinds)
    out = F.lit(0).cast("long")
    for i, k in enumerate(kinds, 1):
        out = F.when(F.col(col) == k, F.lit(bits.bit(i, n)).cast("long")).otherwise(out)
    return out


def stamped(events: DataFrame, watermark: str | None) -> DataFrame:
    """``ts`` as a timestamp with time zone, and late rows bounded by the watermark on streams."""
    own = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return own.withWatermark("ts", watermark) if watermark and events.isStreaming else own


def windowed_context(events: DataFrame, kinds: list[str], window: str, slide: str | None = None, watermark: str | None = "1 hour") -> DataFrame:
    """(start, user_id, mask): the event kinds of each user in each tumbling or sliding window."""
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    own = stamped(events, watermark).groupBy(span.alias("w"), "user_id").agg(F.bit_or(event_mask(kinds)).alias("mask"))
    return own.select(F.col("w.start").alias("start"), "user_id", "mask")


def session_context(events: DataFrame, kinds: list[str], gap: str, watermark: str | None = "1 hour") -> DataFrame:
    """(start, user_id, mask): sessions as objects."""
    own = stamped(events, watermark).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.bit_or(event_mask(kinds)).alias("mask"))
    return own.select(F.col("w.start").alias("start"), "user_id", "mask")


def moving_support(events: DataFrame, kinds: list[str], wanted: int, window: str, slide: str, watermark: str | None = "1 hour") -> DataFrame:
    """(start, user_id, has): does a user show all wanted kinds in the window? Sum ``has`` for the support."""
    own = windowed_context(events, kinds, window, slide, watermark)
    return own.select("start", "user_id", bits.contains(F.col("mask"), F.lit(wanted)).cast("long").alias("has"))


def deduplicated(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """One row an event id; on streams within the watermark."""
    own = stamped(events, watermark)
    return own.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else own.dropDuplicates(["event_id"])


def followed_by(events: DataFrame, first: str, then: str, within: str, watermark: str = "1 hour") -> DataFrame:
    """(user_id, first_ts, then_ts): stream-stream (or batch) interval join of two kinds of events."""
    own = stamped(events, watermark)
    a = own.where(F.col("event_type") == first).select(F.col("user_id").alias("u1"), F.col("ts").alias("first_ts"))
    b = own.where(F.col("event_type") == then).select(F.col("user_id").alias("u2"), F.col("ts").alias("then_ts"))
    met = a.join(b, F.expr(f"u1 = u2 and then_ts >= first_ts and then_ts <= first_ts + interval {within}"))
    return met.select(F.col("u1").alias("user_id"), "first_ts", "then_ts")


def versions(spark: SparkSession, state_path: str) -> list[int]:
    """The versions of a maintained lattice, ascending."""
    path = spark._jvm.org.apache.hadoop.fs.Path(state_path)
    fs = path.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(path):
        return []
    return sorted(int(f.getPath().getName()) for f in fs.listStatus(path) if f.getPath().getName().isdigit())


def latest(spark: SparkSession, state_path: str) -> DataFrame:
    """(intent, support_cnt) of the newest version."""
    return spark.read.parquet(f"{state_path}/{versions(spark, state_path)[-1]}")


def maintain(stream: DataFrame, full: int, state_path: str, checkpoint: str):
    """Keep the concepts of all objects (column mask) seen so far in ``state_path``, one version a batch.

    A batch id is applied once: its version is written under its own name and read by
    the next; a replay rewrites the same version. Returns the started query.
    """
    spark = stream.sparkSession

    def update(batch: DataFrame, batch_id: int) -> None:
        before = [v for v in versions(spark, state_path) if v < batch_id]
        old = spark.read.parquet(f"{state_path}/{before[-1]}") if before else spark.createDataFrame([(full, 0)], "intent long, support_cnt long")
        fresh = batch.groupBy("mask").agg(F.count(F.lit(1)).alias("weight"))
        insert_objects(old, fresh, full).write.mode("overwrite").parquet(f"{state_path}/{batch_id}")

    return stream.writeStream.foreachBatch(update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
