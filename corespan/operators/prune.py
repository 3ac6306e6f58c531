"""What takes vertices out of consideration without a search of their own.

* Core ball: two vertices within r of one vertex are at most 2r apart, so of any pair farther
  apart than ``bound`` one end lies outside the ball of radius floor(bound / 2) about the
  centre, and the others need no evaluation.  One ball a component.
* Pendant chains: from a tip (degree 1) through vertices of degree 2 to an end, s steps
  away.  No vertex within s of the end can be more eccentric than the tip, so the tip stands
  for them.  Where chains compete, the longest at an end wins, then the smallest tip.
* Bound balls: eccentricities of neighbours differ by one at most, so those within
  bound - ecc(x) of an evaluated x cannot exceed the bound.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..lineage import forget, settled, settled_with
from .bfs import level_bfs, spread_bounds


def core_radius(bound: int | Column) -> int | Column:
    return F.floor(bound / 2) if isinstance(bound, Column) else bound // 2


def in_core_ball(bound: int) -> Column:
    """As a filter on the distance from the centre: no search, no job."""
    return F.col("dist_u").isNotNull() & (F.col("dist_u") <= F.lit(core_radius(bound)))


def core_ball_by_search(g: EdgeGraph, center: int, bound: int) -> DataFrame:
    """The same vertices (v) by a search of that many levels, where no distances are kept."""
    return level_bfs(g, center, max_level=core_radius(bound)).dist.select("v")


def core_ball_ring(old: int, new: int) -> Column:
    """What a risen bound adds to the ball; empty while half of it stays the same."""
    return (F.col("dist_u") > core_radius(old)) & (F.col("dist_u") <= core_radius(new))


def component_balls(g: EdgeGraph, centers: DataFrame, bound: int) -> DataFrame:
    """The balls about one centre of each component, by one search from all of them."""
    return level_bfs(g, centers.select("v"), max_level=core_radius(bound)).dist.select("v")


def find_chains(g: EdgeGraph) -> DataFrame:
    """(tip, end, hops, end_is_tip), by pointer doubling along vertices of degree 2."""
    deg = g.vertices
    tips = deg.where("deg = 1").select("v")
    inner = deg.where("deg = 2").select("v")
    # a step from a to b goes on to b's other neighbour where b has two
    steps = g.half_edges.join(inner.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst")
    on = g.half_edges.select(F.col("src").alias("dst"), F.col("dst").alias("nxt"))
    follow = settled(steps.join(on, "dst").where("nxt <> src").select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("dst").alias("na"), F.col("nxt").alias("nb"), F.lit(1).alias("hops")), "follow")
    walk = settled(g.half_edges.join(tips.withColumnRenamed("v", "src"), "src", "left_semi").select(F.col("src").alias("tip"), F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(1).alias("hops")), "walk")
    for _ in range(max(1, math.ceil(math.log2(max(2, g.n)))) + 1):
        jump = follow.select("a", "b", "na", "nb", F.col("hops").alias("more"))
        new = walk.join(jump, ["a", "b"], "left").select("tip", F.coalesce("na", "a").alias("a"), F.coalesce("nb", "b").alias("b"), (F.col("hops") + F.coalesce("more", F.lit(0))).alias("hops"), F.col("more").isNotNull().alias("moved"))
        past, (new, seen) = walk, settled_with(new, "walk", moved=F.count(F.when(F.col("moved"), 1)))
        forget(past)
        walk = new.drop("moved")
        if not seen["moved"]:
            break
        far = follow.select(F.col("a").alias("na"), F.col("b").alias("nb"), F.col("na").alias("fa"), F.col("nb").alias("fb"), F.col("hops").alias("more"))
        past, follow = follow, settled(follow.join(far, ["na", "nb"], "left").select("a", "b", F.coalesce("fa", "na").alias("na"), F.coalesce("fb", "nb").alias("nb"), (F.col("hops") + F.coalesce("more", F.lit(0))).alias("hops")), "follow")
        forget(past)
    return walk.join(tips.select(F.col("v").alias("b"), F.lit(True).alias("t")), "b", "left").select("tip", F.col("b").alias("end"), "hops", F.coalesce("t", F.lit(False)).alias("end_is_tip"))


def prune_chains(g: EdgeGraph, chains: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Vertices (v) that a chain's tip stands for, and the tips that are kept.

    Budgets spread from the ends: an end has as many steps as its longest chain, a neighbour
    one less, and a vertex keeps the most it gets.  What is missing from the longest chain of
    all grows by one a step, so this is a spread of bounds.  A tip goes if a longer chain (or
    as long a one, with a smaller tip) shares its end, or if another end's budget covers its
    own: a neighbour of its end then has one step less than the end, or more."""
    proper = chains.where("not end_is_tip")
    best = proper.groupBy("end").agg(F.max_by(F.struct("tip", "hops"), F.struct("hops", -F.col("tip"))).alias("w"))
    ends, seen = settled_with(best.select(F.col("end").alias("v"), F.col("w.hops").alias("res"), F.col("w.tip").alias("winner")), "ends", most=F.max("res"))
    most = seen.get("most") or 0
    reach = spread_bounds(g, ends.select("v", (F.lit(most) - F.col("res")).alias("start")), most)[0]
    near = g.half_edges.join(ends.withColumnRenamed("v", "src"), "src").select("src", "dst", "res").join(reach.withColumnRenamed("v", "dst"), "dst")
    over = near.where(F.lit(most) - F.col("ub") - 1 >= F.col("res")).select(F.col("src").alias("v")).distinct()
    kept = ends.join(over, "v", "left_anti").select(F.col("winner").alias("v"))
    covered = reach.select("v").unionAll(proper.select(F.col("tip").alias("v"))).distinct().join(kept, "v", "left_anti")
    # a path on its own: both ends are tips, the smaller one stays
    paths = chains.where("end_is_tip")
    kept_paths = paths.where("tip < end").select(F.col("tip").alias("v"))
    gone_paths = paths.where("tip > end").select(F.col("tip").alias("v"))
    return settled(covered.unionAll(gone_paths).distinct(), "chain-pruned"), settled(kept.unionAll(kept_paths), "chain-kept")


def prune_bound_ball(g: EdgeGraph, evaluated: DataFrame, bound: int) -> DataFrame:
    """(v, ub) of the vertices that evaluated ones (v, ecc) below the bound take out."""
    seeds = evaluated.where(F.col("ecc") < bound).select("v", F.col("ecc").alias("start"))
    return spread_bounds(g, seeds, bound)[0]


def extend_bound_balls(g: EdgeGraph, known: DataFrame, old: int, new: int) -> DataFrame:
    """All balls grown to a risen bound by one search from the vertices (v, ub) whose bound
    equals the old one."""
    seeds = known.where(F.col("ub") == old).select("v", F.col("ub").alias("start"))
    return spread_bounds(g, seeds, new)[0]


def small_components(sizes: DataFrame, bound: int) -> DataFrame:
    """Components (comp) too small to hold a path longer than the bound."""
    return sizes.where(F.col("size") - 1 <= bound).select("comp")
