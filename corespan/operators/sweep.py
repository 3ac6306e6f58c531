"""The centre, and the first lower bound of the diameter."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from .bfs import Bfs, level_bfs


def pick_center(g: EdgeGraph, rule: str = "max_degree") -> int | None:
    """The vertex of the highest degree (ties: smallest id), or the smallest id."""
    some = g.vertices.where("deg > 0")
    if rule == "first_id":
        return some.agg(F.min("v")).first()[0]
    return some.agg(F.max_by("v", F.struct("deg", -F.col("v")))).first()[0]


def component_centers(comps: DataFrame, g: EdgeGraph, rule: str = "max_degree") -> DataFrame:
    """comp, v: the centre of each component."""
    best = F.min("v") if rule == "first_id" else F.max_by("v", F.struct("deg", -F.col("v")))
    return comps.join(g.vertices, "v").groupBy("comp").agg(best.alias("v"))


@dataclass
class Sweep:
    center: int
    from_center: Bfs
    far: int
    from_far: Bfs
    bound: int


def double_sweep(g: EdgeGraph, center: int | None = None, direction: str = "auto", threshold: float = 0.10) -> Sweep:
    """Search from the centre (or any vertex), then from a vertex farthest from it: that
    vertex's eccentricity is a lower bound of the diameter."""
    u = pick_center(g) if center is None else center
    first = level_bfs(g, u, direction=direction, threshold=threshold)
    second = level_bfs(g, first.farthest, direction=direction, threshold=threshold)
    return Sweep(u, first, first.farthest, second, second.ecc)
