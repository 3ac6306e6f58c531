"""The state of a run: a row a vertex, a column for each reason to leave it alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from .prune import core_radius

CAUSES = ("degree_0", "core_ball", "chain", "bound_ball", "component", "evaluated", "active")


def initial_state(g: EdgeGraph, dist_u: DataFrame, chain_pruned: DataFrame | None, kept_tips: DataFrame | None, dropped: DataFrame | None = None) -> DataFrame:
    """v, deg, dist_u, ub, ecc, chain_pruned, is_kept_tip, dropped.

    dist_u: v, dist from the centre of its component."""
    flag = lambda df, name: df.select("v").distinct().withColumn(name, F.lit(True)) if df is not None else None
    state = g.vertices.join(dist_u.select("v", F.col("dist").alias("dist_u")), "v", "left")
    for df, name in ((chain_pruned, "chain_pruned"), (kept_tips, "is_kept_tip"), (dropped, "dropped")):
        marks = flag(df, name)
        state = state.join(marks, "v", "left").withColumn(name, F.coalesce(name, F.lit(False))) if marks is not None else state.withColumn(name, F.lit(False))
    return state.select("v", "deg", "dist_u", F.lit(None).cast("int").alias("ub"), F.when(F.col("deg") == 0, 0).cast("int").alias("ecc"), "chain_pruned", "is_kept_tip", "dropped")


def is_active(bound: int | Column, core_ball: bool = True) -> Column:
    """Whether a vertex may still be more eccentric than ``bound`` (its own, if a column).  A
    kept tip stands for vertices inside the ball, too, so the ball does not take it."""
    out = F.col("ecc").isNull() & ~F.col("chain_pruned") & ~F.col("dropped")
    if core_ball:
        out &= outside_ball(bound)
    return out & (F.coalesce(F.col("ub"), F.lit(2**31 - 1)) > bound)


def outside_ball(bound: int | Column) -> Column:
    return F.col("is_kept_tip") | F.col("dist_u").isNull() | (F.col("dist_u") > core_radius(bound))


def cause(bound: int | Column, core_ball: bool = True) -> Column:
    """Why a vertex needs no (more) search, the first reason counting."""
    ball = ~outside_ball(bound) & F.lit(core_ball)
    return (
        F.when(F.col("deg") == 0, "degree_0")
        .when(F.col("searched"), "evaluated")
        .when(ball, "core_ball")
        .when(F.col("chain_pruned"), "chain")
        .when(F.coalesce(F.col("ub"), F.lit(2**31 - 1)) <= bound, "bound_ball")
        .when(F.col("dropped"), "component")
        .otherwise("active")
    )


def pruning_shares(state: DataFrame, bound: int | Column, core_ball: bool = True) -> DataFrame:
    """cause, vertices, percent: shares that sum to 100."""
    rows = state.withColumn("searched", F.col("ecc").isNotNull() & (F.col("deg") > 0)).select(cause(bound, core_ball).alias("cause"))
    from pyspark.sql import Window

    counts = rows.groupBy("cause").agg(F.count(F.lit(1)).alias("vertices"))
    return counts.select("cause", "vertices", (100.0 * F.col("vertices") / F.sum("vertices").over(Window.partitionBy())).alias("percent"))


def first_in_order(active: DataFrame, k: int, order: str, seed: int) -> list:
    """The k vertices (v, top) that come first in the order: a bounded top-k."""
    keys = {
        "random": [F.xxhash64("v", F.lit(seed)), "v"],
        "id": ["v"],
        "ub": [F.desc_nulls_first("ub"), "deg", "v"],
        "low_degree": ["deg", "v"],
    }[order]
    return active.orderBy(*keys).limit(k).select("v", "top").collect()
