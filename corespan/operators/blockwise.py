"""Distances on graphs of large diameter: blocks of vertices settle inside a task.

A level-synchronous search needs as many supersteps as there are levels.  Here a task holds
the half-edges of a block of near-by vertices and corrects distances inside it until nothing
changes; only offers that cross into other blocks travel (the half-edges are dealt out by
block once).  Rounds follow the number of block
borders on shortest paths, not their length.  Blocks without a better offer rest.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..lineage import settled, settled_with

FAR = np.iinfo(np.int32).max


def blocks_by_range(g: EdgeGraph, blocks: int) -> DataFrame:
    """(v, block): equal ranges of ids, where near ids are near in the graph."""
    low, high = g.vertices.agg(F.min("v"), F.max("v")).first()
    width = max(1, -(-(high - low + 1) // blocks))
    return g.vertices.select("v", F.floor((F.col("v") - F.lit(low)) / width).cast("bigint").alias("block"))


def settle(src: np.ndarray, dst: np.ndarray, at: np.ndarray, d: np.ndarray, known: np.ndarray, most: int = FAR - 1) -> tuple[np.ndarray, ...]:
    """Distances of a block's vertices, up to ``most``, after offers d at vertices ``at`` (known:
    which of them are no news).  Gives vertices that changed with their distances, and offers to
    vertices outside with the least distance of each."""
    ids, start = np.unique(src, return_index=True)
    degree = np.diff(np.append(start, len(src)))
    inside = np.searchsorted(ids, dst)
    inside[(inside == len(ids)) | (ids[np.minimum(inside, len(ids) - 1)] != dst)] = -1
    dist, before = np.full(len(ids), FAR, dtype=np.int64), np.full(len(ids), FAR, dtype=np.int64)
    where = np.searchsorted(ids, at)
    np.minimum.at(before, where[known], d[known])
    np.minimum.at(dist, where, d)
    open_ = dist < before
    changed = open_.copy()
    while open_.any():
        level = dist[open_].min()
        front = np.flatnonzero(open_ & (dist == level))
        open_[front] = False
        if level == most:
            continue
        count = degree[front]
        edge = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(start[front], count)
        near = inside[edge]
        near = np.unique(near[near >= 0])
        near = near[dist[near] > level + 1]
        dist[near] = level + 1
        open_[near] = changed[near] = True
    some = np.flatnonzero(changed)
    count = degree[some]
    edge = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + np.repeat(start[some], count)
    out = (inside[edge] < 0) & (np.repeat(dist[some], count) < most)
    target, offer = dst[edge[out]], np.repeat(dist[some] + 1, count)[out]
    names, place = np.unique(target, return_inverse=True)
    best = np.full(len(names), FAR, dtype=np.int64)
    np.minimum.at(best, place, offer)
    return ids[some], dist[some], names, best


class Blocks:
    """The half-edges by block, dealt out once: rounds move offers only."""

    def __init__(self, g: EdgeGraph, blocks: DataFrame):
        """blocks: v, block; every block must fit a task."""
        self.g, self.blocks = g, blocks
        parts = int(g.spark.conf.get("spark.sql.shuffle.partitions"))
        edges = g.half_edges.select("src", "dst").join(blocks.select(F.col("v").alias("src"), F.col("block").alias("its")), "src").select(F.col("its").alias("block"), "src", "dst")
        self.edges = edges.repartition(parts, "block").persist(StorageLevel.MEMORY_AND_DISK)

    def close(self) -> None:
        self.edges.unpersist()

    def spread(self, seeds: DataFrame, bound: int) -> tuple[DataFrame, int]:
        """What ``bfs.spread_bounds`` gives: upper bounds (v, ub) that spread from seeds (v, start)
        while they are within ``bound``, and the number of rounds."""
        least = seeds.groupBy("v").agg(F.min("start").cast("int").alias("dist")).where(F.col("dist") <= bound)
        found, rounds = self.distances(least.select(F.lit(0).cast("bigint").alias("root"), "v", "dist"), most=bound)
        return found.select("v", F.col("dist").alias("ub")), rounds

    def distances(self, roots: DataFrame, fold: int = 8, most: int = FAR - 1) -> tuple[DataFrame, int]:
        """(root, v, dist) and the number of rounds.  roots: root, v (and dist, if not 0), the
        vertices that the search called ``root`` starts from.  All searches go on together,
        until no block has a better offer, and as far as ``most``.  A round writes what it
        changed; every ``fold`` rounds that is put together."""
        spark, fields = self.g.spark, "root bigint, v bigint, dist int"

        def run(left, right):
            out = []
            if left.num_rows and right.num_rows:
                order = np.argsort(left.column("src").to_numpy(), kind="stable")
                src, dst = left.column("src").to_numpy()[order], left.column("dst").to_numpy()[order]
                root, v, d, known = (right.column(c).to_numpy() for c in ("root", "v", "dist", "known"))
                for r in np.unique(root[~known]):
                    some = root == r
                    got = settle(src, dst, v[some], d[some].astype(np.int64), known[some], most)
                    out.append((np.full(len(got[0]) + len(got[2]), r), np.concatenate([got[0], got[2]]), np.concatenate([got[1], got[3]]).astype(np.int32), np.arange(len(got[0]) + len(got[2])) < len(got[0])))
            cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out else [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, bool)]
            return pa.Table.from_arrays([pa.array(c) for c in cols], names=["root", "v", "dist", "inside"])

        parts: list[DataFrame] = []
        roots = roots if "dist" in roots.columns else roots.withColumn("dist", F.lit(0))
        news, rows, rounds = roots.select("root", "v", "dist"), 1, 0
        while rows:
            rounds += 1
            there = news.join(self.blocks, "v").select("block", "root", "v", "dist", F.lit(False).alias("known"))
            if parts:
                active = there.select("block", "root").distinct()
                old = together(parts).join(self.blocks, "v").join(active, ["block", "root"], "left_semi")
                there = there.unionAll(old.select("block", "root", "v", "dist", F.lit(True).alias("known")))
            step = settled(self.edges.groupBy("block").cogroup(there.groupBy("block")).applyInArrow(run, f"{fields}, inside boolean"), "step")
            offers = step.where("not inside").groupBy("root", "v").agg(F.min("dist").alias("offer"))
            parts.append(step.where("inside").select("root", "v", "dist"))
            if len(parts) > fold:
                parts = [settled(together(parts), "dist")]
            news, seen = settled_with(offers.join(together(parts), ["root", "v"], "left").where("dist is null or offer < dist").select("root", "v", F.col("offer").alias("dist")), "news", rows=F.count(F.lit(1)))
            rows = seen["rows"]
        # isolated vertices reach themselves
        return settled(together([*parts, roots.select("root", "v", "dist")]), "dist"), rounds


def together(parts: list[DataFrame]) -> DataFrame:
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionAll(p)
    return rows.groupBy("root", "v").agg(F.min("dist").alias("dist"))


def block_distances(g: EdgeGraph, root: int, blocks: DataFrame) -> tuple[DataFrame, int]:
    """(v, dist) from a root, and the number of rounds."""
    held = Blocks(g, blocks)
    dist, rounds = held.distances(g.spark.createDataFrame([(0, int(root))], "root bigint, v bigint"))
    held.close()
    return dist.select("v", "dist"), rounds
