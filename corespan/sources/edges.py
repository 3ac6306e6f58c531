"""Readers of edge files in common formats, all to undirected edges (a, b)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..lineage import settled


def read_edge_list(spark: SparkSession, path: str, sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """Lines of two ids (more fields are ignored); blank lines and comments don't count."""
    parts = F.split(F.trim("value"), sep)
    lines = spark.read.text(path).where((F.trim("value") != "") & ~F.trim("value").startswith(comment))
    return lines.select(F.try_element_at(parts, F.lit(1)).try_cast("bigint").alias("a"), F.try_element_at(parts, F.lit(2)).try_cast("bigint").alias("b")).where("a is not null and b is not null")


def read_coordinate(spark: SparkSession, path: str) -> DataFrame:
    """Coordinate format: comments by %, one line of sizes (three numbers, the first such
    line), then 1-based pairs; values are dropped, ids become 0-based."""
    lines = spark.read.text(path).where(~F.trim("value").startswith("%") & (F.trim("value") != "")).select("value", F.monotonically_increasing_id().alias("i"))
    head = lines.agg(F.min("i")).first()[0]
    parts = F.split(F.trim("value"), r"\s+")
    return lines.where(F.col("i") != F.lit(head)).select((parts[0].cast("bigint") - 1).alias("a"), (parts[1].cast("bigint") - 1).alias("b"))


def read_dimacs(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``a u v [weight]`` or ``e u v``; others are comments and headers."""
    hit = r"^[ae]\s+(\d+)\s+(\d+)"
    lines = spark.read.text(path).where(F.col("value").rlike(hit))
    return lines.select(F.regexp_extract("value", hit, 1).cast("bigint").alias("a"), F.regexp_extract("value", hit, 2).cast("bigint").alias("b"))


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", a: str = "src", b: str = "dst") -> DataFrame:
    """Parquet, ORC, JSON lines, CSV with a header, or whatever else the session can read."""
    reader = spark.read.option("header", "true") if fmt == "csv" else spark.read
    return reader.format(fmt).load(path).select(F.col(a).cast("bigint").alias("a"), F.col(b).cast("bigint").alias("b"))


def dictionary(values: DataFrame, column: str = "value") -> DataFrame:
    """(value, id): ids from 0 in the order of the distinct values, without sorting them in one
    task: ranges are numbered each, and shifted by the sizes of those before."""
    ranged = settled(values.select(F.col(column).alias("value")).where("value is not null").distinct().repartitionByRange("value").withColumn("range", F.spark_partition_id()), "dictionary")
    sizes = ranged.groupBy("range").agg(F.count(F.lit(1)).alias("size"))
    before = F.coalesce(F.sum("size").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    here = F.row_number().over(Window.partitionBy("range").orderBy("value"))
    return ranged.withColumn("here", here).join(F.broadcast(sizes.select("range", before.alias("before"))), "range").select("value", (F.col("before") + F.col("here") - 1).alias("id"))
