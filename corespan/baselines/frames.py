"""The methods to compare with, on tables: for graphs beyond what a task holds.

Their in-task versions are in ``operators.local``; all give the exact value, but for the
double-sweep estimate, and look at all components.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..lineage import settled
from ..operators.bfs import ecc_by_waves, level_bfs, twins
from ..operators.components import connected_components
from ..operators.diameter import Run, eccentricities, exact_diameter, fits_tasks
from ..operators.sweep import component_centers, double_sweep
from ..operators.theory import all_pairs_frame  # noqa: F401


def at_any_size(g: EdgeGraph, method: str) -> Run:
    """A method in tasks where every component fits one, else on tables."""
    if fits_tasks(g, settled(connected_components(g), "comps")):
        return exact_diameter(g, engine="local", method=method)[1]
    return exact_diameter(g, engine="frame")[1] if method == "core_first" else globals()[method](g)


def all_pairs(g: EdgeGraph) -> Run:
    """A search from every vertex, in waves of bit-parallel roots."""
    ecc = eccentricities(g, engine="frame")
    return Run(g.name, g.n, int(ecc.agg(F.max("ecc")).first()[0] or 0), (None, None), full_bfs=g.n)


def fringe_descent(g: EdgeGraph, wave: int = 256, budget: float | None = None) -> Run:
    """Levels of the search from each component's centre, from the farthest inward, all their
    vertices evaluated (of those with the same neighbours one, which has their eccentricity); ends as soon as the best exceeds twice the next level.  All components
    at once: one search serves all centres, and vertices of two levels' depth are no farther
    apart than their sum, in whichever component.  budget: seconds after which it gives up."""
    began = time.perf_counter()
    first = level_bfs(g, component_centers(connected_components(g), g).select("v"))
    run = Run(g.name, g.n, first.ecc, (None, None), full_bfs=first.sizes[0] if first.sizes else 0, supersteps=first.ecc)
    for level in range(first.ecc, 0, -1):
        for got, steps in ecc_by_waves(g, twins(g, first.dist.where(F.col("dist") == level)).select(F.col("twin").alias("v")).distinct(), wave):
            run.full_bfs, run.supersteps, run.bound = run.full_bfs + len(got), run.supersteps + steps, max(run.bound, *got.values())
            if beyond(began, budget):
                run.timed_out = True
                return run
        if run.bound > 2 * (level - 1):
            break
    return run


def beyond(began: float, budget: float | None) -> bool:
    return budget is not None and time.perf_counter() - began > budget


def upper_bound_sweep(g: EdgeGraph, budget: float | None = None) -> Run:
    """Vertices by decreasing upper bound; each search lowers the bounds of its component."""
    began = time.perf_counter()
    sweep = double_sweep(g)
    run = Run(g.name, g.n, max(sweep.bound, sweep.from_center.ecc), (None, None), full_bfs=2, supersteps=sweep.bound + sweep.from_center.ecc)
    bounds = g.vertices.where("deg > 0").select("v", F.lit(2**31 - 1).alias("ub"))

    def lowered(bounds: DataFrame, v: int, ecc: int, dist: DataFrame) -> DataFrame:
        seen = dist.select("v", (F.col("dist") + ecc).alias("new"))
        done = F.when(F.col("v") == v, -1)
        return settled(bounds.join(seen, "v", "left").select("v", F.coalesce(done, F.least("ub", F.coalesce("new", "ub"))).alias("ub")), "bounds")

    bounds = lowered(bounds, sweep.center, sweep.from_center.ecc, sweep.from_center.dist)
    bounds = lowered(bounds, sweep.far, sweep.bound, sweep.from_far.dist)
    while True:
        top = bounds.where(F.col("ub") > run.bound).orderBy(F.desc("ub"), "v").first()
        if top is None or beyond(began, budget):
            run.timed_out = top is not None
            return run
        found = level_bfs(g, top.v)
        run.full_bfs, run.supersteps, run.bound = run.full_bfs + 1, run.supersteps + found.ecc, max(run.bound, found.ecc)
        bounds = lowered(bounds, top.v, found.ecc, found.dist)


def interval_bounds(g: EdgeGraph, budget: float | None = None) -> Run:
    """Lower and upper bounds of all eccentricities, drawn together by searches from vertices
    of the largest upper and of the smallest lower bound in turn."""
    run, turn, began = Run(g.name, g.n, 0, (None, None)), True, time.perf_counter()
    bounds = g.vertices.where("deg > 0").select("v", "deg", F.lit(0).alias("low"), F.lit(2**31 - 1).alias("up"))
    while True:
        open_ = bounds.where((F.col("up") > run.bound) & (F.col("low") < F.col("up")))
        top = open_.orderBy(*((F.desc("up"), F.desc("deg"), "v") if turn else ("low", F.desc("deg"), "v"))).first()
        if top is None or beyond(began, budget):
            run.timed_out = top is not None
            return run
        turn, found = not turn, level_bfs(g, top.v)
        e, near = found.ecc, found.dist.select("v", "dist")
        low = F.greatest("low", F.coalesce(F.greatest(F.col("dist"), F.lit(e) - F.col("dist")), F.lit(0)))
        up = F.least("up", F.coalesce(F.col("dist") + e, F.lit(2**31 - 1)))
        exact = F.when(F.col("v") == top.v, F.lit(e))
        bounds = settled(bounds.join(near, "v", "left").select("v", "deg", F.coalesce(exact, low).cast("int").alias("low"), F.coalesce(exact, up).cast("int").alias("up")), "bounds")
        run.full_bfs, run.supersteps = run.full_bfs + 1, run.supersteps + e
        run.bound = max(run.bound, e, bounds.agg(F.max("low")).first()[0])


def approx_double_sweep(g: EdgeGraph, repeats: int = 1, seed: int = 1) -> int:
    """A lower bound only: the best of sweeps from the centre and from random vertices."""
    best = double_sweep(g).bound
    for r in g.vertices.where("deg > 0").orderBy(F.xxhash64("v", F.lit(seed))).limit(repeats - 1).collect():
        best = max(best, double_sweep(g, r.v).bound)
    return best
