"""Tables, context grids and result frames in and out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context

TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("header", True).csv(path)


def load_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def load_jdbc(spark: SparkSession, url: str, table: str, part_col: str, low: int, high: int, parts: int, **options: str) -> DataFrame:
    """A database table read in parallel ranges of a numeric column."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=part_col, lowerBound=str(low), upperBound=str(high), numPartitions=str(parts), **options).load()


def save(df: DataFrame, path: str, partition_by: str | None = None) -> None:
    writer = df.write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)


def write_grid(ctx: Context, path: str) -> None:
    """A text grid: one line of attribute names, then ``object<TAB>X.X`` lines."""
    crosses = F.translate(F.lpad(F.bin("mask"), ctx.n, "0"), "10", "X.")
    rows = ctx.rows.select(F.concat_ws("\t", F.col("obj").cast("string"), crosses).alias("value"))
    head = ctx.spark.createDataFrame([("#\t" + "\t".join(ctx.attrs),)], "value string")
    head.unionAll(rows).write.mode("overwrite").text(path)


def read_grid(spark: SparkSession, path: str) -> Context:
    lines = spark.read.text(path)
    attrs = lines.where(F.col("value").startswith("#\t")).first()[0].split("\t")[1:]
    parts = F.split("value", "\t")
    own = lines.where(~F.col("value").startswith("#\t")).select(parts[0].cast("long").alias("obj"), F.conv(F.translate(parts[1], "X.", "10"), 2, 10).cast("long").alias("mask"))
    return Context(own, attrs)


def incidence(ctx: Context) -> DataFrame:
    """(obj, attr)."""
    return ctx.rows.select("obj", F.explode(bits.to_items(F.col("mask"), ctx.n)).alias("attr"))
