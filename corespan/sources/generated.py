"""Generated graphs: edges (a, b) as arithmetic over a range."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

def edges(df: DataFrame, a, b) -> DataFrame:
    return df.select(a.cast("bigint").alias("a"), b.cast("bigint").alias("b"))


def path(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n - 1), F.col("id"), F.col("id") + 1)


def cycle(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n), F.col("id"), (F.col("id") + 1) % n)


def star(spark: SparkSession, leaves: int) -> DataFrame:
    return edges(spark.range(1, leaves + 1), F.lit(0), F.col("id"))


def complete(spark: SparkSession, n: int) -> DataFrame:
    return edges(spark.range(n * n), F.floor(F.col("id") / n), F.col("id") % n).where("a < b")


def lattice(spark: SparkSession, rows: int, cols: int) -> DataFrame:
    cells = spark.range(rows * cols)
    return edges(cells.where((F.col("id") % cols) < cols - 1), F.col("id"), F.col("id") + 1).unionAll(edges(cells.where(F.col("id") < (rows - 1) * cols), F.col("id"), F.col("id") + cols))


def torus(spark: SparkSession, rows: int, cols: int) -> DataFrame:
    cells, r, c = spark.range(rows * cols), F.floor(F.col("id") / cols), F.col("id") % cols
    return edges(cells, F.col("id"), r * cols + (c + 1) % cols).unionAll(edges(cells, F.col("id"), ((r + 1) % rows) * cols + c))


def comb(spark: SparkSession, n: int) -> DataFrame:
    return path(spark, n).unionAll(edges(spark.range(n), F.col("id"), F.col("id") + n))


def binary_tree(spark: SparkSession, depth: int) -> DataFrame:
    return edges(spark.range(2, 2 ** (depth + 1)), F.floor(F.col("id") / 2), F.col("id"))


def random_pairs(spark: SparkSession, n: int, m: int, seed: int = 1) -> DataFrame:
    pick = lambda k: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(n))
    return edges(spark.range(m), pick(0), pick(1))


def rmat(spark: SparkSession, k: int, m: int, seed: int = 1, shares: tuple[int, int, int] = (57, 19, 19)) -> DataFrame:
    """Recursive quadrants: for each bit of the two ids one of four, by these percentages."""
    a = b = F.lit(0)
    s1, s2, s3 = shares[0], shares[0] + shares[1], sum(shares)
    for i in range(k):
        h = F.pmod(F.xxhash64("id", F.lit(seed), F.lit(i)), F.lit(100))
        a = a + F.when(h < s2, 0).otherwise(1 << i)
        b = b + F.when((h < s1) | (h >= s2) & (h < s3), 0).otherwise(1 << i)
    return edges(spark.range(m), a, b)
