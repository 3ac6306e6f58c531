"""What runs cost, and how they compare."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..operators.diameter import Run


def time_runs(fn: Callable[[], object], repeats: int = 9, budget: float | None = None) -> dict:
    """Median seconds of several runs; past the budget, none (timed_out)."""
    seconds: list[float] = []
    for _ in range(repeats):
        began = time.perf_counter()
        fn()
        seconds.append(time.perf_counter() - began)
        if budget is not None and sum(seconds) > budget:
            return {"median": None, "runs": seconds, "timed_out": True}
    return {"median": statistics.median(seconds), "runs": seconds, "timed_out": False}


def throughput(n: int, seconds: float | None) -> float | None:
    """Vertices a second, all vertices counted."""
    return None if not seconds else n / seconds


def geo_mean(column: str) -> Column:
    """As an aggregate; rows that are null or not positive don't count."""
    return F.exp(F.avg(F.when(F.col(column) > 0, F.ln(column))))


def speedup_matrix(runs: DataFrame) -> DataFrame:
    """runs: graph, method, seconds (null: timed out).  For each pair of methods the geometric
    mean, least and greatest speed-up over graphs that both finish."""
    a = runs.select("graph", F.col("method").alias("method_a"), F.col("seconds").alias("sa"))
    b = runs.select("graph", F.col("method").alias("method_b"), F.col("seconds").alias("sb"))
    both = a.join(b, "graph", "full").where("method_a <> method_b and sa is not null and sb is not null").withColumn("speedup", F.col("sb") / F.col("sa"))
    return both.groupBy("method_a", "method_b").agg(geo_mean("speedup").alias("geo_mean"), F.min("speedup").alias("worst"), F.max("speedup").alias("best"), F.count(F.lit(1)).alias("graphs"))


def profile_graph(g: EdgeGraph) -> DataFrame:
    """graph, n, half_edges, avg_degree, max_degree, leaves, isolated."""
    v = g.vertices
    return v.agg(
        F.lit(g.name).alias("graph"),
        F.count(F.lit(1)).alias("n"),
        F.sum("deg").alias("half_edges"),
        F.avg("deg").alias("avg_degree"),
        F.max("deg").cast("bigint").alias("max_degree"),
        F.count(F.when(F.col("deg") == 1, 1)).alias("leaves"),
        F.count(F.when(F.col("deg") == 0, 1)).alias("isolated"),
    )


def degree_histogram(g: EdgeGraph) -> DataFrame:
    """deg, vertices, rank and share of vertices up to that degree."""
    rows = g.vertices.groupBy("deg").agg(F.count(F.lit(1)).alias("vertices"))
    upto = F.sum("vertices").over(Window.orderBy("deg").rowsBetween(Window.unboundedPreceding, 0))
    return rows.select(F.col("deg").cast("bigint").alias("deg"), "vertices", F.rank().over(Window.orderBy(F.desc("deg"))).cast("bigint").alias("rank_from_top"), (upto / F.sum("vertices").over(Window.partitionBy())).alias("share_upto"))


def stage_shares(g: EdgeGraph, run: Run) -> DataFrame:
    """graph, stage, percent of the run's time."""
    rest = max(0.0, run.seconds - sum(run.stages.values()))
    spent = run.stages | {"other": run.stages.get("other", 0.0) + rest}
    total = sum(spent.values()) or 1.0
    return g.spark.createDataFrame([(g.name, k, 100.0 * v / total) for k, v in sorted(spent.items())], "graph string, stage string, percent double")


def batch_redundancy(serial: Run, batched: Run) -> int:
    """Searches that a batched run makes beyond those of one that goes a vertex at a time."""
    return batched.full_bfs - serial.full_bfs


def estimate_gap(exact: int, estimate: int) -> int:
    return exact - estimate


def report_cube(rows: DataFrame, value: str = "seconds") -> DataFrame:
    """rows: graph, method, stage and a value; sums over every combination of the three."""
    return rows.cube("graph", "method", "stage").agg(F.sum(value).alias("total"), F.count(F.lit(1)).alias("rows"), F.grouping_id().cast("bigint").alias("level"))


def pivot_report(rows: DataFrame, value: str = "traversals") -> DataFrame:
    """A row a graph, a column a method."""
    return rows.groupBy("graph").pivot("method").agg(F.first(value))
