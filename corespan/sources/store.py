"""Graphs, and what runs report, on disk."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import EdgeGraph, build_graph


def save_graph(g: EdgeGraph, path: str, buckets: int = 16) -> None:
    """Half-edges in folders by a hash of src, sorted within: a small frontier reads only the
    buckets of its vertices."""
    half = g.half_edges.withColumn("bucket", bucket_of("src", buckets))
    half.repartition(buckets, "bucket").sortWithinPartitions("src", "dst").write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/half_edges")
    g.vertices.write.mode("overwrite").parquet(f"{path}/vertices")
    meta = json.dumps({"name": g.name, "n": g.n, "m": g.m, "buckets": buckets})
    g.spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def bucket_of(column: str, buckets: int):
    return F.pmod(F.hash(column), F.lit(buckets)).cast("int")


def load_graph(spark: SparkSession, path: str) -> EdgeGraph:
    meta = json.loads(spark.read.text(f"{path}/meta").first().value)
    half = spark.read.parquet(f"{path}/half_edges").select("src", "dst", "bucket")
    return EdgeGraph(meta["name"], half.select("src", "dst"), spark.read.parquet(f"{path}/vertices"), meta["n"], meta["m"])


def edges_of(spark: SparkSession, path: str, vertices: list[int]) -> DataFrame:
    """Half-edges of a few vertices: partition pruning by their buckets."""
    meta = json.loads(spark.read.text(f"{path}/meta").first().value)
    ids = spark.createDataFrame([(v,) for v in vertices], "src bigint")
    wanted = sorted({r.b for r in ids.select(bucket_of("src", meta["buckets"]).alias("b")).collect()})
    return spark.read.parquet(f"{path}/half_edges").where(F.col("bucket").isin(wanted)).join(F.broadcast(ids), "src", "left_semi").select("src", "dst")


def save_table(g: EdgeGraph, name: str, buckets: int = 16) -> None:
    """Half-edges as a bucketed table, so that joins on src need no shuffle of them."""
    g.half_edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(name)


def load_table_graph(spark: SparkSession, table: str, name: str = "graph") -> EdgeGraph:
    half = spark.table(table)
    return build_graph(half.select(F.col("src").alias("a"), F.col("dst").alias("b")), name)


def write_metrics(rows: DataFrame, path: str) -> None:
    rows.write.mode("append").parquet(path)
