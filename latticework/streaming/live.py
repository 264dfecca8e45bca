"""Queries that run as streams: files in, watermarks and state, available now, files out."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.plans.contexts import KINDS, SPECS, mask_sql
from latticework.sources.tables import load
from latticework.streaming import contexts as T


def folder(spark: SparkSession) -> str:
    """A fresh folder in the shared checkpoint folder; only a local master without one (tests) gets a temporary one."""
    sc = spark.sparkContext
    shared = sc.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not shared and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return f"{shared or tempfile.mkdtemp(prefix='streams-')}/stream-{uuid.uuid4().hex}"


def arriving(spark: SparkSession, sf_dir: str, table: str, files_a_batch: int = 64) -> DataFrame:
    """A table's files as a stream."""
    return spark.readStream.schema(load(spark, sf_dir, table).schema).option("maxFilesPerTrigger", files_a_batch).parquet(f"{sf_dir}/{table}.parquet*")  # a pattern: the table may be one file


def finished(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is available, and read what it wrote."""
    spark, at = stream.sparkSession, folder(stream.sparkSession)
    query = stream.writeStream.outputMode(mode).format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out")


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily contexts of users, emitted once the watermark has passed a day's end."""
    own = T.windowed_context(arriving(spark, sf_dir, "events"), KINDS, "1 day", watermark="1 hour")
    return finished(own).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", "mask")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supports of {view, click} in two-day windows a day apart."""
    own = T.moving_support(arriving(spark, sf_dir, "events"), KINDS, 0b11000, "2 days", "1 day")
    return finished(own).groupBy("start").agg(F.sum("has").alias("support_cnt")).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "support_cnt")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event delivered twice, counted once."""
    own = arriving(spark, sf_dir, "events")
    once = T.deduplicated(own.unionByName(arriving(spark, sf_dir, "events")), "1 hour")
    return finished(once.select("event_id", "event_type")).groupBy("event_type").agg(F.count(F.lit(1)).alias("events"))


def clicks_to_purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The interval join of two streams."""
    own = T.followed_by(arriving(spark, sf_dir, "events"), "click", "purchase", "6 hours")
    return finished(own).groupBy("user_id").agg(F.count(F.lit(1)).alias("pairs"))


def with_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream of events against the table of customers."""
    users = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    own = arriving(spark, sf_dir, "events").join(users, "user_id").select("c_mktsegment", "event_type")
    return finished(own).groupBy("c_mktsegment", "event_type").agg(F.count(F.lit(1)).alias("events"))


def incremental_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The concepts of the part context, kept up to date as files of parts arrive."""
    spec, at = SPECS["part"], folder(spark)
    masks = arriving(spark, sf_dir, "part", 1).select(F.expr(f"CAST({mask_sql(spec)} AS BIGINT)").alias("mask"))
    T.maintain(masks, (1 << spec.n) - 1, f"{at}/lattice", f"{at}/state").awaitTermination()
    return T.latest(spark, f"{at}/lattice")
