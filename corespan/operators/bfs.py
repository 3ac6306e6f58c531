"""Level-synchronous breadth-first search as joins.

A level's frontier is a table.  The next one is what its neighbours are, less the frontier
itself and the one before: in an undirected graph neighbours of a level lie in it, or in the
level before or after, so nothing older needs to be looked at.  Small frontiers are pushed
(joined to the half-edges, by broadcast below a checked size); once a frontier holds more
than a tenth of the vertices, unvisited vertices pull instead: each needs only one neighbour
in the frontier, a semi-join.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import BROADCAST_ROWS, EdgeGraph, around, small
from ..lineage import forget, new_path, remove, settled, settled_with


@dataclass
class Bfs:
    dist: DataFrame  # v, dist
    ecc: int
    reached: int
    farthest: int | None  # the smallest vertex of the last level
    sizes: list[int]  # of the levels
    pulled: list[int]  # levels found by pulling


def expand_frontier(g: EdgeGraph, frontier: DataFrame, rows: int) -> DataFrame:
    """Push: the distinct neighbours (v) of the frontier (v)."""
    return around(g, frontier.select(F.col("v").alias("src")), rows).select(F.col("dst").alias("v")).distinct()


def pull_unvisited(g: EdgeGraph, unvisited: DataFrame, frontier: DataFrame, rows: int) -> DataFrame:
    """Pull: the vertices not seen yet (v) that have a neighbour in the frontier."""
    from_left = g.half_edges.join(unvisited.withColumnRenamed("v", "src"), "src", "left_semi")
    return from_left.join(small(frontier.select(F.col("v").alias("dst")), rows), "dst", "left_semi").select(F.col("src").alias("v")).distinct()


def level_bfs(g: EdgeGraph, roots: int | list[int] | DataFrame, max_level: int | None = None, direction: str = "auto", threshold: float = 0.10) -> Bfs:
    """Distances from one root, or to the nearest of several.

    direction: push, pull, or auto (pull above threshold * n).  Levels are kept as partitions
    of one table by ``dist``, so that a filter on distance reads only the levels it needs.
    A level is one job: it is counted while it is written."""
    spark, path = g.spark, new_path(g.spark, "bfs")
    if not isinstance(roots, DataFrame):
        roots = spark.createDataFrame([(int(r),) for r in ([roots] if isinstance(roots, int) else roots)], "v bigint")

    def write(rows: DataFrame, i: int) -> tuple[DataFrame, int, int | None]:
        table, seen = settled_with(rows, "level", f"{path}/dist={i}", size=F.count(F.lit(1)), first=F.min("v"))
        return table, seen["size"], seen.get("first")

    now, size, farthest = write(roots.select("v").distinct(), 0)
    levels, sizes, firsts, pulled, left, left_to = [now], [size], [farthest], [], None, 0
    while sizes[-1] and (max_level is None or len(sizes) <= max_level):
        i, now = len(sizes), levels[-1]
        if direction == "pull" or direction == "auto" and sizes[-1] > threshold * g.n:
            before = left if left is not None else g.vertices.where("deg > 0").select("v")
            for seen in levels[left_to:]:  # what was found since the set was last written
                before = before.join(seen, "v", "left_anti")
            forgotten, left, left_to = left, settled(before, "unvisited"), i
            forget(forgotten)
            nxt = pull_unvisited(g, left, now, sizes[-1])
            pulled.append(i)
        else:
            nxt = expand_frontier(g, now, sizes[-1]).join(small(now, sizes[-1]), "v", "left_anti")
            if i > 1:
                nxt = nxt.join(small(levels[-2], sizes[-2]), "v", "left_anti")
        table, size, first = write(nxt, i)
        levels.append(table)
        sizes.append(size)
        firsts.append(first)
    forget(left)
    if sizes[-1] == 0:
        sizes.pop()
    last = len(sizes) - 1
    dist = spark.read.schema("v bigint, dist int").parquet(path)
    return Bfs(dist, max(last, 0), sum(sizes), firsts[last] if sizes else None, sizes, [p for p in pulled if p <= last])


def bit_rows(g: EdgeGraph, roots: list[int]) -> DataFrame:
    """(v, word, bits): 64 roots to a word, one bit each."""
    rows = []
    for i, r in enumerate(roots):
        bit = 1 << (i % 64)
        rows.append((int(r), i // 64, bit - (1 << 64) if bit >= 1 << 63 else bit))
    return g.spark.createDataFrame(rows, "v bigint, word int, bits bigint")


#: Waves that run side by side: their supersteps are small jobs, which leave cores idle.
SIDE = 6
#: Rows of a wave's front up to which it is broadcast.  The driver holds such a table twice while
#: it is made, each row (v, word, bits) with its place in a hash table, for all waves side by side.
WAVE_BROADCAST_ROWS = BROADCAST_ROWS // (4 * SIDE)


class Wave:
    """Searches from many roots that advance together, as bits; a superstep ORs the bits of a
    vertex's neighbours, combined before the shuffle.  Levels are kept until ``close``."""

    def __init__(self, g: EdgeGraph, roots: list[int], path: str | None = None):
        self.g, self.roots = g, list(dict.fromkeys(int(r) for r in roots))
        self.path = path or new_path(g.spark, "wave")
        self.ecc, self.supersteps = dict.fromkeys(self.roots, 0), 0
        words = range(-(-len(self.roots) // 64))
        facts = {f"w{w}": F.bit_or(F.when(F.col("word") == w, F.col("bits"))) for w in words} | {"rows": F.count(F.lit(1))}
        before, now, rows = None, settled(bit_rows(g, self.roots), "bits", f"{self.path}/level=0"), len(self.roots)
        while rows:
            got = around(g, now.withColumnRenamed("v", "src"), rows, WAVE_BROADCAST_ROWS).groupBy(F.col("dst").alias("v"), "word").agg(F.bit_or("bits").alias("bits"))
            new = got.join(now.withColumnRenamed("bits", "b0"), ["v", "word"], "left")
            known = F.coalesce("b0", F.lit(0))
            if before is not None:
                new = new.join(before.withColumnRenamed("bits", "b1"), ["v", "word"], "left")
                known = known.bitwiseOR(F.coalesce("b1", F.lit(0)))
            new = new.select("v", "word", F.col("bits").bitwiseAND(F.bitwise_not(known)).alias("bits")).where("bits <> 0")
            self.supersteps += 1
            before, (now, seen) = now, settled_with(new, "bits", f"{self.path}/level={self.supersteps}", **facts)
            rows = seen["rows"]
            for w in words if rows else ():
                bits = (seen[f"w{w}"] or 0) & ((1 << 64) - 1)
                for i in range(w * 64, min(len(self.roots), w * 64 + 64)):
                    if bits >> (i % 64) & 1:
                        self.ecc[self.roots[i]] = self.supersteps

    def bounds(self, radius: dict[int, int] | None = None) -> DataFrame:
        """(v, ub): the least of ecc + distance over the roots, within a radius of each (none:
        any).  No search: a filter on the levels kept."""
        most = max(radius.values(), default=-1) if radius is not None else self.supersteps
        rows = self.g.spark.read.schema("v bigint, word int, bits bigint, level int").parquet(self.path).where(F.col("level") <= most)
        near = []
        for i, r in enumerate(self.roots):
            has = (F.col("word") == i // 64) & (F.getbit("bits", F.lit(i % 64)) == 1)
            if radius is not None:
                has &= F.col("level") <= radius.get(r, -1)
            near.append(F.when(has, F.lit(self.ecc[r])))
        least = near[0] if len(near) == 1 else F.least(*near)
        return rows.select("v", (least + F.col("level")).cast("int").alias("ub")).where("ub is not null").groupBy("v").agg(F.min("ub").alias("ub"))

    def close(self) -> None:
        remove(self.g.spark, self.path)


def multi_root_ecc(g: EdgeGraph, roots: list[int]) -> tuple[dict[int, int], int]:
    """Eccentricity of each root, in as many supersteps as the largest, and their number."""
    wave = Wave(g, roots)
    wave.close()
    return wave.ecc, wave.supersteps


def twins(g: EdgeGraph, vertices: DataFrame) -> DataFrame:
    """(v, twin) of vertices (v) with edges: the least of those that have the very same neighbours.
    Twins are as far from everything else as each other, so their eccentricities are equal.
    Neighbours are compared by two sums of their hashes and their number."""
    of = g.half_edges.join(vertices.select(F.col("v").alias("src")), "src", "left_semi").groupBy(F.col("src").alias("v"))
    wide = lambda seed: F.xxhash64("dst", F.lit(seed)).cast("decimal(20,0)")
    same = of.agg(F.count(F.lit(1)).alias("k"), F.sum(wide(1)).alias("h1"), F.sum(wide(2)).alias("h2"))
    least = same.groupBy("k", "h1", "h2").agg(F.min("v").alias("twin"))
    return same.join(least, ["k", "h1", "h2"]).select("v", "twin")


def ecc_by_waves(g: EdgeGraph, roots: DataFrame, wave: int):
    """(root: eccentricity, supersteps) of waves of the roots (v, distinct), in the order of
    their ids and ``SIDE`` waves at a time: the driver holds their ids only."""
    last = None
    with ThreadPoolExecutor(SIDE) as pool:
        while True:
            rest = roots if last is None else roots.where(F.col("v") > last)
            some = [r.v for r in rest.orderBy("v").limit(wave * SIDE).collect()]
            if not some:
                return
            yield from pool.map(lambda lo: multi_root_ecc(g, some[lo : lo + wave]), range(0, len(some), wave))  # noqa: B023
            last = some[-1]


def spread_bounds(g: EdgeGraph, seeds: DataFrame, bound: int) -> tuple[DataFrame, int]:
    """seeds (v, start): upper bounds known at some vertices.  A neighbour's eccentricity is
    one more at most, so bounds spread outward while they are within ``bound``; each vertex
    keeps the least.  Gives (v, ub), seeds included, and the number of supersteps.

    Vertices settle by increasing bound, each in one round: a round writes its own vertices
    and looks at the two rounds before, and at the seeds still to come."""
    path = new_path(g.spark, "ub")
    waiting, seen = settled_with(seeds.groupBy("v").agg(F.min("start").cast("int").alias("ub")).where(F.col("ub") <= bound), "seeds", low=F.min("ub"), high=F.max("ub"), rows=F.count(F.lit(1)))
    out = g.spark.read.schema("v bigint, ub int").parquet
    if not seen["rows"]:
        settled(waiting.select("v"), "ub", f"{path}/ub=0")
        return out(path), 0
    rounds, steps = {}, 0
    for level in range(seen["low"], bound + 1):
        before, last = rounds.get(level - 2), rounds.get(level - 1)
        if not (last and last[1]) and level > seen["high"]:
            break
        new = waiting.where(F.col("ub") == level).select("v")
        for i in range(seen["low"], level - 1):  # a seed that was reached before its turn
            if level <= seen["high"] and rounds[i][1]:
                new = new.join(small(*rounds[i]), "v", "left_anti")
        if last and last[1]:
            near = around(g, last[0].withColumnRenamed("v", "src"), last[1]).select(F.col("dst").alias("v"))
            if before and before[1]:
                near = near.join(small(*before), "v", "left_anti")
            new = new.unionAll(near).distinct().join(small(*last), "v", "left_anti")
            steps += 1
        table, facts = settled_with(new, "ub", f"{path}/ub={level}", rows=F.count(F.lit(1)))
        rounds[level] = table, facts["rows"]
    forget(waiting)
    return out(path), steps


def neighbourhood_function(g: EdgeGraph, root: int) -> DataFrame:
    """level, size, reached: vertices at each distance, and within it."""
    from pyspark.sql import Window

    sizes = level_bfs(g, root).dist.groupBy("dist").agg(F.count(F.lit(1)).alias("size"))
    return sizes.select(F.col("dist").alias("level"), "size", F.sum("size").over(Window.orderBy("dist")).alias("reached"))
