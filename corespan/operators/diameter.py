"""The exact diameter: double sweep, core ball, chains, then batches of searches with bound
balls until no vertex can beat the bound."""

from __future__ import annotations

import time
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import EdgeGraph
from ..lineage import Manifest, forget, new_path, settled, settled_before, settled_with
from . import local
from .bfs import Wave, ecc_by_waves, level_bfs, multi_root_ecc, spread_bounds, twins
from .blockwise import Blocks, blocks_by_range
from .components import component_sizes, connected_components
from .prune import component_balls, core_radius, find_chains, prune_chains, small_components
from .state import first_in_order, initial_state, outside_ball, pruning_shares
from .sweep import component_centers, pick_center

#: Half-edges of a component up to which one task solves it (about 60 bytes each).
LOCAL_HALF_EDGES = 10_000_000
#: Half-edges of a block, about, where blocks are made here.
BLOCK_HALF_EDGES = 2_000_000
RESULT = "graph string, n bigint, m bigint, components bigint, is_connected boolean, diameter double, max_component_diameter bigint, largest_component_diameter bigint, endpoint_a bigint, endpoint_b bigint"
METRICS = "graph string, method string, full_bfs bigint, core_ball_calls bigint, traversals bigint, supersteps bigint, seconds double, throughput_vps double, timed_out boolean"


@dataclass
class Run:
    """What a run found, and what it took."""

    graph: str
    n: int
    bound: int
    ends: tuple[int | None, int | None]
    full_bfs: int = 0
    core_ball_calls: int = 0
    supersteps: int = 0
    stages: dict[str, float] = field(default_factory=dict)
    shares: DataFrame | None = None
    seconds: float = 0.0
    timed_out: bool = False
    components: int = 0
    top: int | None = None  # largest eccentricity of the components with most vertices

    @property
    def traversals(self) -> int:
        return self.full_bfs + self.core_ball_calls


class Stages:
    """Seconds by stage."""

    def __init__(self):
        self.spent: dict[str, float] = {}

    def __call__(self, name: str):
        return _Stage(self.spent, name)


class _Stage:
    def __init__(self, spent: dict[str, float], name: str):
        self.spent, self.name = spent, name

    def __enter__(self):
        self.began = time.perf_counter()

    def __exit__(self, *_):
        self.spent[self.name] = self.spent.get(self.name, 0.0) + time.perf_counter() - self.began


class Bounds:
    """The best eccentricity found: of any component, and of those with most vertices."""

    def __init__(self, all_: int, top: int):
        self.all, self.top = all_, top

    def of(self, top: bool) -> int:
        return self.top if top else self.all

    def column(self) -> Column:
        return F.when(F.col("top"), F.lit(self.top)).otherwise(F.lit(self.all))

    def raised(self, found: list[tuple[int, bool]]) -> Bounds:
        return Bounds(max([self.all, *(e for e, _ in found)]), max([self.top, *(e for e, top in found if top)]))


class BlockWave:
    """Searches from many roots by blocks; gives what ``bfs.Wave`` gives."""

    def __init__(self, blocks: Blocks, roots: list[int]):
        spark = blocks.g.spark
        self.roots = list(dict.fromkeys(int(r) for r in roots))
        self.dist, self.supersteps = blocks.distances(spark.createDataFrame([(r, r) for r in self.roots], "root bigint, v bigint"))
        self.ecc = {r.root: r.ecc for r in self.dist.groupBy("root").agg(F.max("dist").alias("ecc")).collect()}

    def bounds(self, radius: dict[int, int] | None = None) -> DataFrame:
        near = [(r, self.ecc[r], 2**31 - 1 if radius is None else radius.get(r, -1)) for r in self.roots]
        near = F.broadcast(self.dist.sparkSession.createDataFrame(near, "root bigint, e int, most int"))
        return self.dist.join(near, "root").where("dist <= most").groupBy("v").agg(F.min(F.col("dist") + F.col("e")).cast("int").alias("ub"))

    def close(self) -> None:
        forget(self.dist)


class LaneWave:
    """Searches from very many roots (v) in components that each fit a task, dealt out over
    tasks: one job, however many levels.  Gives eccentricities; bounds spread from those."""

    def __init__(self, g: EdgeGraph, comps: DataFrame, roots: list[int], graphs: DataFrame):
        """graphs: as ``packed`` gives them."""
        mine = g.spark.createDataFrame([(r,) for r in roots], "v bigint").join(comps, "v").select("comp", "v")
        self.ecc = {r.v: r.ecc for r in ecc_in_lanes(g, graphs, mine).select("v", "ecc").collect()}
        self.supersteps = max(self.ecc.values())

    def close(self) -> None:
        pass


class Search:
    """How distances are found: by levels, or by blocks of vertices."""

    def __init__(self, g: EdgeGraph, blocks: DataFrame | None, direction: str, threshold: float):
        self.g, self.direction, self.threshold = g, direction, threshold
        self.blocks = Blocks(g, blocks) if blocks is not None else None

    def nearest(self, roots: DataFrame) -> tuple[DataFrame, int]:
        """(v, dist) to the nearest of the roots (v), and the number of supersteps."""
        if self.blocks is None:
            found = level_bfs(self.g, roots, direction=self.direction, threshold=self.threshold)
            return found.dist, len(found.sizes)
        dist, rounds = self.blocks.distances(roots.select(F.lit(0).cast("bigint").alias("root"), "v"))
        return dist.select("v", "dist"), rounds

    def wave(self, roots: list[int]) -> Wave | BlockWave:
        return Wave(self.g, roots) if self.blocks is None else BlockWave(self.blocks, roots)

    def spread(self, seeds: DataFrame, bound: int) -> tuple[DataFrame, int]:
        """As ``spread_bounds``; by blocks, its rounds don't follow the bound either."""
        return spread_bounds(self.g, seeds, bound) if self.blocks is None else self.blocks.spread(seeds, bound)

    def close(self) -> None:
        if self.blocks is not None:
            self.blocks.close()


class Found:
    """What a run has learned: a folder of steps, each with the eccentricities (v, ecc, top)
    and the bounds (v, ub, top) that it added.  Nothing known is written again."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def eccentricities(self, after: int = -1) -> DataFrame:
        return self.spark.read.schema("v bigint, ecc int, top boolean, step int").parquet(f"{self.path}/ecc").where(F.col("step") > after)

    def bounds(self, after: int = -1) -> DataFrame:
        return self.spark.read.schema("v bigint, ub int, top boolean, step int").parquet(f"{self.path}/ub").where(F.col("step") > after)

    def add(self, step: int, ecc: DataFrame, ub: DataFrame | None) -> int:
        """Gives the number of bounds added."""
        settled(ecc.select("v", F.col("ecc").cast("int").alias("ecc"), "top"), "ecc", f"{self.path}/ecc/step={step}")
        ub = self.spark.createDataFrame([], "v bigint, ub int, top boolean") if ub is None else ub.select("v", F.col("ub").cast("int").alias("ub"), "top")
        return settled_with(ub, "ub", f"{self.path}/ub/step={step}", rows=F.count(F.lit(1)))[1]["rows"]


#: Steps after which the vertices still open are written anew.
FOLD = 8
#: Roots of a wave beyond the given batch, once balls take out little: on tables, and where
#: lanes of roots are dealt out over tasks.  A larger batch has so many times the roots.
WAVE_ROOTS, LANE_ROOTS, GROWTH = 1024, 65_536, 16
#: Rows (root, v) of a wave by blocks beyond which roots are dealt out in lanes, if these fit.
BLOCK_ROWS = 2_000_000


def core_first_frames(g: EdgeGraph, o: local.Options, comps: DataFrame | None = None, *, blocks: DataFrame | None = None, direction: str = "auto", threshold: float = 0.10, ball: str = "filter", bound_mode: str = "ball", component_cutoff: bool = True, budget: float | None = None, resume: str | None = None) -> Run:
    """The method on tables of any size, for all components at once: each has a centre, a core
    ball and a double sweep of its own, and two searches serve all of them.

    comps: v, comp, where they are known.  blocks: (v, block) to search by blocks instead of
    levels, for graphs of large diameter.  ball: filter (on kept distances) or search.
    bound_mode: ball, or full (each search lowers the bounds of its whole component).  A batch of
    64 or more may grow beyond that where balls take out little; the searches are the same.
    component_cutoff: components too small to hold a longer path go.  budget: seconds after
    which the run gives up.  resume: a folder where progress is kept; a run that finds some
    there goes on from it."""
    began, stages, spark = time.perf_counter(), Stages(), g.spark
    run = Run(g.name, g.n, 0, (None, None))
    if g.m == 0:
        run.shares = pruning_shares(initial_state(g, spark.createDataFrame([], "v bigint, dist int"), None, None), 0)
        run.ends = (first, first) if (first := g.vertices.agg(F.min("v")).first()[0]) is not None else (None, None)
        run.components = g.n
        return run
    manifest = Manifest(spark, resume) if resume else None
    past = manifest.last() if manifest else None
    search, balls = Search(g, blocks, direction, threshold), o.bound_ball and bound_mode == "ball"
    comps = settled(connected_components(g), "comps") if comps is None else comps
    wide, lanes, graphs = o.batch >= 64 and bound_mode == "ball" and budget is None, False, None
    if wide:
        lanes = fits_tasks(g, comps)
    largest = max(o.batch, LANE_ROOTS if lanes else WAVE_ROOTS if wide and blocks is None else o.batch)
    if past:
        step, facts = past
        state, open_, folded = settled_before(spark, facts["state"]), settled_before(spark, facts["open"]), facts["folded"]
        found, bounds, batch, run.ends = Found(spark, facts["found"]), Bounds(*facts["bounds"]), facts["batch"], tuple(facts["ends"])
        run.components, run.full_bfs, run.core_ball_calls, run.supersteps = facts["counts"]
    else:
        found, step, batch, folded = Found(spark, new_path(spark, "found")), 0, min(4, o.batch), 0
        with stages("other"):
            sizes, seen = settled_with(component_sizes(g, comps), "sizes", many=F.count(F.lit(1)), most=F.max("size"), edged=F.count(F.when(F.col("edges") > 0, 1)))
            run.components = seen["many"]
            centers = component_centers(comps, g, o.center) if seen["edged"] > 1 else spark.createDataFrame([(pick_center(g, o.center),)], "v bigint").join(comps, "v")
            large = sizes.where("edges > 0").select("comp", (F.col("size") == seen["most"]).alias("top"))
            centers = settled(centers.join(large, "comp"), "centers")
        with stages("ecc_bfs"):
            dist_u, first = search.nearest(centers)
            placed = dist_u.join(comps, "v")
            far = placed.groupBy("comp").agg(F.max("dist").alias("ecc"), F.max_by("v", F.struct("dist", -F.col("v"))).alias("far"))
            far = settled(centers.join(far, "comp"), "far")  # comp, v, top, ecc, far
            dist_w, second = search.nearest(far.select(F.col("far").alias("v")))
            back = dist_w.join(comps, "v").groupBy("comp").agg(F.max("dist").alias("back"), F.max_by("v", F.struct("dist", -F.col("v"))).alias("other"))
            ends = settled(far.join(back, "comp").withColumn("best", F.greatest("ecc", "back")), "ends")
            pair = F.struct("best", -F.col("comp"), "far", F.when(F.col("back") >= F.col("ecc"), F.col("other")).otherwise(F.col("v")).alias("other"))
            seen = ends.agg(F.max(F.when(F.col("top"), F.col("best"))).alias("top"), F.max(pair).alias("pair"), F.count(F.when(F.col("v") == F.col("far"), 1)).alias("lone"), F.count(F.lit(1)).alias("many")).first()
        run.full_bfs, run.supersteps = 2 * seen.many - seen.lone, first + second
        bounds, run.ends = Bounds(seen.pair.best, seen.top), (seen.pair.far, seen.pair.other)
        with stages("core_ball"):
            if ball == "search" and o.core_ball:
                dist_u = component_balls(g, centers, bounds.all).withColumn("dist", F.lit(0))
            run.core_ball_calls += o.core_ball * seen.many
        with stages("chains"):
            pruned, kept = prune_chains(g, find_chains(g)) if o.chains else (None, None)
        with stages("other"):
            few = small_components(sizes, bounds.all).join(large.where("not top"), "comp", "left_semi")
            dropped = comps.join(few, "comp", "left_semi").select("v") if component_cutoff else None
            state = initial_state(g, dist_u, pruned, kept, dropped).drop("ub", "ecc")
            state = settled(state.join(comps.join(large.where("top"), "comp", "left_semi").select("v", F.lit(True).alias("top")), "v", "left").withColumn("top", F.coalesce("top", F.lit(False))), "state")
            known = ends.select("v", "ecc", "top").unionAll(ends.select(F.col("far").alias("v"), F.col("back").alias("ecc"), "top")).groupBy("v", "top").agg(F.max("ecc").alias("ecc"))
            known = settled(known, "known")
        with stages("bound_ball"):
            ub = None
            if balls:
                ub, steps = spread(search, known.select("v", F.col("ecc").alias("start"), "top"), bounds, state)
                run.supersteps += steps
            found.add(step, known, ub)
        open_ = settled(without(state.where("deg > 0 and not chain_pruned and not dropped"), found, -1, balls).select("v", "deg", "dist_u", "is_kept_tip", "top", F.lit(None).cast("int").alias("ub")), "open")
        if manifest:
            save(manifest, step, run, state, open_, folded, found, bounds, batch)
    while True:
        with stages("other"):
            if step - folded >= FOLD or manifest and step > folded:
                old, open_, folded = open_, settled(without(open_, found, folded, balls), "open"), step
                if not manifest:
                    forget(old)
            active = without(open_, found, folded, balls) if step > folded else open_
            if o.core_ball:
                active = active.where(outside_ball(bounds.column()))
            active = active.where(F.coalesce("ub", F.lit(2**31 - 1)) > bounds.column())
            roots = {r.v: r.top for r in first_in_order(active, batch, o.order, o.seed)}
        if not roots:
            break
        if budget is not None and time.perf_counter() - began > budget:
            run.timed_out = True
            break
        many = len(roots) > o.batch or lanes and blocks is not None and len(roots) * g.n > BLOCK_ROWS
        with stages("ecc_bfs"):
            if many and lanes and graphs is None:
                graphs = packed(component_half_edges(g, comps))
            wave = LaneWave(g, comps, list(roots), graphs) if many and lanes else search.wave(list(roots))
        run.full_bfs, run.supersteps, step = run.full_bfs + len(roots), run.supersteps + wave.supersteps, step + 1
        got = [(wave.ecc[v], top) for v, top in roots.items()]
        old, bounds = bounds, bounds.raised(got)
        if bounds.all > old.all:
            run.ends = (min(v for v, e in wave.ecc.items() if e == bounds.all), None)
        if core_radius(bounds.all) > core_radius(old.all):
            run.core_ball_calls += o.core_ball
            if ball == "search" and o.core_ball:
                with stages("core_ball"):
                    inside = component_balls(g, component_centers(settled(connected_components(g), "comps"), g, o.center), bounds.all)
                    open_ = settled(open_.drop("dist_u").join(inside.withColumn("dist_u", F.lit(0)), "v", "left").select(open_.columns), "open")
        with stages("bound_ball"):
            exact = spark.createDataFrame([(v, wave.ecc[v], top) for v, top in roots.items()], "v bigint, ecc int, top boolean")
            ub = None
            if o.bound_ball and bound_mode == "full":
                ub = settled(wave.bounds().join(state.select("v", "top"), "v"), "full")
                open_ = settled(open_.join(ub.select("v", F.col("ub").alias("new")), "v", "left").withColumn("ub", F.least("ub", "new").cast("int")).drop("new"), "open")
            elif o.bound_ball and many:
                ub, steps = spread(search, exact.select("v", F.col("ecc").alias("start"), "top"), bounds, state)
                run.supersteps += steps
            elif o.bound_ball:
                for top in {*roots.values()}:
                    near = wave.bounds({v: bounds.of(top) - wave.ecc[v] for v, t in roots.items() if t == top}).withColumn("top", F.lit(top))
                    ub = near if ub is None else ub.unionAll(near)
            if balls:
                for top in (True, False):
                    if bounds.of(top) > old.of(top):  # all balls that reached the old bound grow, by one search
                        rim = found.bounds().where((F.col("ub") == old.of(top)) & (F.col("top") == top)).select("v", F.col("ub").alias("start"))
                        rim = rim.unionAll(found.eccentricities().where((F.col("ecc") == old.of(top)) & (F.col("top") == top)).select("v", F.col("ecc").alias("start")))
                        more, steps = search.spread(rim, bounds.of(top))
                        ub, run.supersteps = ub.unionAll(more.withColumn("top", F.lit(top))), run.supersteps + steps
            gone = found.add(step, exact, ub)
            wave.close()
        # while balls take out more than is searched, small batches waste fewer searches; in lanes a
        # search costs far less than a batch
        batch = batch if balls and gone > (256 if lanes else 4) * len(roots) else min(largest, batch * GROWTH) if wide else min(o.batch, batch * 2)
        if manifest:
            save(manifest, step, run, state, open_, folded, found, bounds, batch)
    if run.ends[1] is None:
        with stages("ecc_bfs"):
            last = search.nearest(spark.createDataFrame([(run.ends[0],)], "v bigint"))[0]
            run.ends = (run.ends[0], last.agg(F.max_by("v", F.struct("dist", -F.col("v")))).first()[0])
    search.close()
    run.bound, run.top, run.stages, run.seconds = bounds.all, bounds.top, stages.spent, time.perf_counter() - began
    last = state.join(found.eccentricities().groupBy("v").agg(F.max("ecc").alias("ecc")), "v", "left").join(found.bounds().groupBy("v").agg(F.min("ub").alias("ub")), "v", "left")
    run.shares = pruning_shares(last, bounds.column(), o.core_ball)
    return run


def without(rows: DataFrame, found: Found, after: int, balls: bool) -> DataFrame:
    """rows (v, ...) that the steps after one neither searched nor, by balls, bounded."""
    rows = rows.join(found.eccentricities(after).select("v"), "v", "left_anti")
    return rows.join(found.bounds(after).select("v"), "v", "left_anti") if balls else rows


def spread(search: Search, seeds: DataFrame, bounds: Bounds, state: DataFrame) -> tuple[DataFrame, int]:
    """(v, ub, top) from seeds (v, start, top), each within the bound of its component."""
    if bounds.all == bounds.top:
        ub, steps = search.spread(seeds, bounds.all)
        return ub.join(state.select("v", "top"), "v"), steps
    parts = [search.spread(seeds.where(F.col("top") == top), bounds.of(top)) for top in (True, False)]
    return parts[0][0].withColumn("top", F.lit(True)).unionAll(parts[1][0].withColumn("top", F.lit(False))), parts[0][1] + parts[1][1]


def save(manifest: Manifest, step: int, run: Run, state: DataFrame, open_: DataFrame, folded: int, found: Found, bounds: Bounds, batch: int) -> None:
    facts = {"state": state.__dict__["settled_at"], "open": open_.__dict__["settled_at"], "folded": folded, "found": found.path, "bounds": (bounds.all, bounds.top)}
    manifest.write(step, **facts, batch=batch, ends=run.ends, counts=(run.components, run.full_bfs, run.core_ball_calls, run.supersteps))


# ---------------------------------------------------------------- components in tasks

LOCAL_FIELDS = "comp bigint, size bigint, edges bigint, diam bigint, endpoint_a bigint, endpoint_b bigint, full_bfs bigint, core_ball_calls bigint, supersteps bigint, c_degree_0 bigint, c_core_ball bigint, c_chain bigint, c_bound_ball bigint, c_evaluated bigint"


def solve_components(g: EdgeGraph, comps: DataFrame, method: str = "core_first", options: local.Options | None = None) -> DataFrame:
    """A row a component with its largest eccentricity, solved in a task of its own.

    comps: v, comp.  Components with edges only; each must fit a task."""
    return solve_groups(component_half_edges(g, comps), method, options)


def solve_groups(rows: DataFrame, method: str = "core_first", options: local.Options | None = None) -> DataFrame:
    """rows: comp, src, dst, the half-edges of many graphs.  A row a graph, as above."""
    o = asdict(options or local.Options())
    names = [f.split()[0] for f in LOCAL_FIELDS.split(", ")]

    def run(key, table):
        lg = local.LocalGraph(table.column("src").to_numpy(), table.column("dst").to_numpy())
        ends = (None, None)
        if method == "core_first":
            best, ends, c = local.core_first(lg, local.Options(**o))
        else:
            best, c = local.METHODS[method](lg)
        causes = [c.causes.get(k, 0) for k in ("degree_0", "core_ball", "chain", "bound_ball", "evaluated")]
        row = [key[0].as_py(), lg.n, len(lg.to) // 2, best, *ends, c.full_bfs, c.ball_calls, c.supersteps, *causes]
        return pa.Table.from_arrays([pa.array([x], pa.int64()) for x in row], names=names)

    return rows.groupBy("comp").applyInArrow(run, LOCAL_FIELDS)


#: Half-edges times roots that one task searches, about; a lane of roots has five times that, as
#: its graph has to get there first.
LANE_WORK = 200_000_000
#: Lanes at most, for each core: every lane reads its component's graph.
LANES_A_CORE = 4
#: Bytes of a packed graph that travel as one row.
PIECE = 1 << 22
#: Levels up to which searches look at most of the graph, wherever their roots lie.
FEW_LEVELS = 32


def packed(half: DataFrame) -> DataFrame:
    """comp, half, piece, data: the graph of each component (half-edges comp, src, dst) as bytes,
    cut in pieces, and the number of its half-edges.
    Made once; what lanes read is then a sixth of the half-edges as rows, and needs no sorting."""

    def pack(key, table):
        data = local.LocalGraph(table.column("src").to_numpy(), table.column("dst").to_numpy()).packed()
        pieces = [data[lo : lo + PIECE] for lo in range(0, len(data), PIECE)]
        return pa.Table.from_arrays([pa.array(np.full(len(pieces), key[0].as_py())), pa.array(np.full(len(pieces), table.num_rows)), pa.array(np.arange(len(pieces), dtype=np.int32)), pa.array(pieces, pa.binary())], names=["comp", "half", "piece", "data"])

    return settled(half.groupBy("comp").applyInArrow(pack, "comp bigint, half bigint, piece int, data binary"), "packed")


def ecc_in_lanes(g: EdgeGraph, graphs: DataFrame, roots: DataFrame, lanes: int | None = None, bounded: bool = False) -> DataFrame:
    """(comp, v, ecc) of the roots (comp, v), dealt out over tasks that each hold the component's
    graph (of ``packed``).  A lane's roots lie close together, 64 at a time.  lanes:
    so many for every component."""
    most = LANES_A_CORE * g.spark.sparkContext.defaultParallelism

    def search(key, table):
        piece = table.column("piece").to_numpy()
        data, order = table.column("data"), np.argsort(piece, kind="stable")
        lg = local.LocalGraph.unpacked(b"".join(data[int(i)].as_py() for i in order[piece[order] >= 0]))
        mine = np.searchsorted(lg.ids, np.sort(table.column("v").to_numpy()[piece < 0]))
        if len(mine) and (lg.slots is not None or lg.ecc(int(mine[0])) > FEW_LEVELS):
            mine = lg.near_together(mine)
        lane, of = key[1].as_py(), key[2].as_py()
        mine = mine[np.arange(len(mine)) // 64 % of == lane]
        ecc = lg.all_ecc(mine, bounded, ordered=True)
        return pa.Table.from_arrays([pa.array(np.full(len(mine), key[0].as_py())), pa.array(lg.ids[mine]), pa.array(ecc.astype(np.int32))], names=["comp", "v", "ecc"])

    work = graphs.where("piece = 0").select("comp", "half").join(roots.groupBy("comp").agg(F.count(F.lit(1)).alias("open")), "comp")
    work, seen = settled_with(work.select("comp", (F.col("open") * F.col("half")).cast("double").alias("work")), "work", total=F.sum("work"))
    deal = F.lit(lanes) if lanes else F.least(F.ceil(F.col("work") / (5 * LANE_WORK)), F.ceil(F.col("work") * most / (seen.get("total") or 1.0)))
    work = work.select("comp", F.greatest(F.lit(1), deal).cast("int").alias("lanes"))
    rows = graphs.select("comp", "piece", "data", F.lit(0).cast("bigint").alias("v")).unionAll(roots.select("comp", F.lit(-1), F.lit(None).cast("binary"), "v"))
    rows = rows.join(work, "comp").select("comp", F.explode(F.sequence(F.lit(0), F.col("lanes") - 1)).alias("lane"), "lanes", "piece", "data", "v")
    # a fixed number of parts: few bytes a lane, but much work, which must not be put together
    return rows.repartition(2 * most, "comp", "lane", "lanes").groupBy("comp", "lane", "lanes").applyInArrow(search, "comp bigint, v bigint, ecc int")


def component_half_edges(g: EdgeGraph, comps: DataFrame) -> DataFrame:
    """comp, src, dst."""
    return g.half_edges.join(comps.withColumnRenamed("v", "src"), "src").select("comp", "src", "dst")


def ecc_in_tasks(g: EdgeGraph, comps: DataFrame, lanes: int | None = None) -> DataFrame:
    """(v, ecc) of every vertex; isolated ones 0.  A task a component settles what it can by
    bounds, a small one all; the roots left open are dealt out over tasks, each with the
    component's half-edges.  lanes: all roots are dealt out over so many tasks at once."""

    def first(table):
        lg = local.LocalGraph(table.column("src").to_numpy(), table.column("dst").to_numpy())
        every = np.arange(lg.n)
        ecc = lg.all_ecc(every, True) if lg.n * len(lg.to) <= LANE_WORK else lg.bounded_ecc(every)
        return pa.Table.from_arrays([pa.array(lg.ids), pa.array(ecc.astype(np.int32))], names=["v", "ecc"])

    alone = g.vertices.where("deg = 0").select("v", F.lit(0).alias("ecc"))
    half = component_half_edges(g, comps)
    roots = comps.join(g.vertices.where("deg > 0").select("v"), "v", "left_semi")
    if not lanes:
        done = settled(half.groupBy("comp").applyInArrow(first, "v bigint, ecc int"), "bounded")
        alone, roots = alone.unionAll(done.where("ecc >= 0")), roots.join(done.where("ecc < 0"), "v", "left_semi")
        if done.where("ecc < 0").isEmpty():
            return alone
    return ecc_in_lanes(g, packed(half.join(roots.select("comp").distinct(), "comp", "left_semi")), roots, lanes, bool(lanes)).select("v", "ecc").unionAll(alone)


def solve_in_lanes(g: EdgeGraph, comps: DataFrame, method: str) -> DataFrame:
    """As ``solve_components``, for baselines of very many searches (all_pairs, fringe_descent): a
    component with more of them than a task can do has them dealt out over tasks."""
    sizes = component_sizes(g, comps).where("edges > 0")
    heavy = settled(sizes.where(F.col("size") * F.col("edges") * 2 > LANE_WORK), "heavy")
    if heavy.isEmpty():
        return solve_components(g, comps, method)
    half = component_half_edges(g, comps.join(heavy.select("comp"), "comp", "left_semi"))

    def fringe(key, table):
        """The levels that a descent from the farthest one would go through, if the best found
        there stays the best."""
        lg = local.LocalGraph(table.column("src").to_numpy(), table.column("dst").to_numpy())
        dist = lg.distances([lg.center()])
        far = np.flatnonzero(dist == dist.max())
        best = max(int(dist.max()), int(lg.all_ecc(far).max()))
        some = lg.ids[2 * dist.astype(np.int64) >= best]
        return pa.Table.from_arrays([pa.array(np.full(len(some), key[0].as_py())), pa.array(some)], names=["comp", "v"])

    if method == "all_pairs":
        roots = comps.join(heavy.select("comp"), "comp", "left_semi").select("comp", "v")
    else:
        roots = settled(half.groupBy("comp").applyInArrow(fringe, "comp bigint, v bigint"), "fringe")
    found = ecc_in_lanes(g, packed(half), roots).groupBy("comp").agg(F.max("ecc").cast("bigint").alias("diam"), F.count(F.lit(1)).alias("full_bfs"), F.sum("ecc").alias("supersteps"))
    rest = [F.lit(None).cast("bigint").alias("endpoint_a"), F.lit(None).cast("bigint").alias("endpoint_b"), "full_bfs", F.lit(0).cast("bigint").alias("core_ball_calls"), "supersteps", *[F.lit(0).cast("bigint").alias(c) for c in ("c_degree_0", "c_core_ball", "c_chain", "c_bound_ball", "c_evaluated")]]
    done = found.join(heavy, "comp").select("comp", "size", "edges", "diam", *rest)
    return solve_components(g, comps.join(heavy.select("comp"), "comp", "left_anti"), method).unionAll(done)


def fits_one_task(g: EdgeGraph) -> bool:
    """Whether one task can hold the whole graph."""
    return 2 * g.m <= LOCAL_HALF_EDGES


def fits_tasks(g: EdgeGraph, comps: DataFrame) -> bool:
    """Whether every component's half-edges fit a task."""
    return 2 * (component_sizes(g, comps).agg(F.max("edges")).first()[0] or 0) <= LOCAL_HALF_EDGES


def eccentricities(g: EdgeGraph, roots: list[int] | None = None, engine: str = "auto", wave: int = 1024, lanes: int | None = None) -> DataFrame:
    """(v, ecc) of the given vertices, or of all.  engine: frame, local (tasks), or auto (local
    where every component fits a task)."""
    if roots is not None:
        return g.spark.createDataFrame(list(multi_root_ecc(g, roots)[0].items()), "v bigint, ecc int")
    if engine != "frame":
        comps = settled(connected_components(g), "comps")
        if engine == "local" or fits_tasks(g, comps):
            return ecc_in_tasks(g, comps, lanes)
    alone = g.vertices.where("deg = 0").select("v", F.lit(0).cast("int").alias("ecc"))
    path, first = new_path(g.spark, "ecc"), True
    same = settled(twins(g, g.vertices.where("deg > 0")), "twins")
    for got, _ in ecc_by_waves(g, same.where("v = twin").select("v"), wave):
        g.spark.createDataFrame(list(got.items()), "v bigint, ecc int").coalesce(1).write.mode("append").parquet(path)
        first = False
    return alone if first else same.join(g.spark.read.parquet(path).withColumnRenamed("v", "twin"), "twin").select("v", "ecc").unionAll(alone)


def summarise(g: EdgeGraph, count: int, bound: int, largest: int | None, ends: tuple) -> DataFrame:
    """The result row.  A disconnected graph's diameter is infinite; the largest eccentricity
    of any component, and that of the components with most vertices, are finite."""
    row = (g.name, g.n, g.m, count, count <= 1, float("inf") if count > 1 else float(bound) if g.n else None, bound if g.n else None, (bound if count == 1 else largest) if g.n else None, *ends)
    return g.spark.createDataFrame([row], RESULT)


def exact_diameter(g: EdgeGraph, *, center: str = "max_degree", core_ball: bool = True, chains: bool = True, bound_ball: bool = True, order: str = "random", seed: int = 42, batch: int = 64, engine: str = "auto", method: str = "core_first", blocks: DataFrame | None = None, **frame_options) -> tuple[DataFrame, Run]:
    """The result row and the run.

    engine: frame (tables, any size), block (the same, searches by blocks of vertices, for
    large diameters; blocks: v, block, equal ranges of ids where none are given), local (a task
    a component), whole (one task for all), or auto (local where every component fits a task,
    else frame).  method: of the local and whole engines.  budget (frame, block, whole): seconds
    after which a run gives up, ``timed_out``."""
    o = local.Options(center, core_ball, chains, bound_ball, order, seed, batch)
    began = time.perf_counter()
    if engine == "whole":
        return solve_whole(g, o, began, method, frame_options.get("budget"))
    comps = settled(connected_components(g), "comps")
    if engine == "auto":
        engine = "local" if method != "core_first" or fits_tasks(g, comps) else "frame"
    if engine == "local":
        rows = settled(solve_in_lanes(g, comps, method) if method in ("all_pairs", "fringe_descent") else solve_components(g, comps, method, o), "solved")
        total = rows.agg(
            F.max(F.struct("diam", -F.col("comp"), "endpoint_a", "endpoint_b")).alias("best"),
            F.max(F.struct("size", "diam")).alias("largest"),
            F.count(F.lit(1)).alias("parts"),
            *[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("full_bfs", "core_ball_calls", "supersteps", "c_core_ball", "c_chain", "c_bound_ball", "c_evaluated")],
        ).first()
        alone = g.vertices.where("deg = 0").agg(F.min("v").alias("first"), F.count(F.lit(1)).alias("many")).first()
        ends = (total.best.endpoint_a, total.best.endpoint_b) if total.best else (alone.first, alone.first)
        run = Run(g.name, g.n, total.best.diam if total.best else 0, ends, total.full_bfs, total.core_ball_calls, total.supersteps)
        run.components, run.top = total.parts + alone.many, total.largest.diam if total.largest else 0
        run.seconds = time.perf_counter() - began
        zero = g.n - sum(total[c] for c in ("c_core_ball", "c_chain", "c_bound_ball", "c_evaluated"))
        if method == "core_first" and g.n:
            run.shares = g.spark.createDataFrame([(k, v, 100.0 * v / g.n) for k, v in (("degree_0", zero), *((c, total[f"c_{c}"]) for c in ("core_ball", "chain", "bound_ball", "evaluated"))) if v], "cause string, vertices bigint, percent double")
        return summarise(g, run.components, run.bound, run.top, run.ends), run
    if engine == "block" and blocks is None:
        blocks = blocks_by_range(g, max(g.spark.sparkContext.defaultParallelism, -(-2 * g.m // BLOCK_HALF_EDGES)))
    run = core_first_frames(g, o, comps, blocks=blocks if engine == "block" else None, **frame_options)
    return summarise(g, run.components, run.bound, run.top, run.ends), run


def solve_whole(g: EdgeGraph, o: local.Options, began: float, method: str = "core_first", budget: float | None = None) -> tuple[DataFrame, Run]:
    """A graph of a checked size in one task: one job, no rounds.  A run that gives up after its
    budget is ``timed_out`` and has no diameter."""
    if not fits_one_task(g):
        raise ValueError("too many half-edges for one task")
    options = asdict(o)
    causes = ("degree_0", "core_ball", "chain", "bound_ball", "component", "tree", "evaluated")

    def run(table):
        src, dst, lone = (table.column(c).to_numpy() for c in ("src", "dst", "lone"))
        lg = local.LocalGraph(src[~lone], dst[~lone], src[lone])
        if budget is not None:
            lg.until = time.perf_counter() + budget
        try:
            if method == "core_first":
                best, ends, c, parts, largest = local.core_first_parts(lg, local.Options(**options))
            else:
                best, ends, c, parts, largest = local.method_parts(lg, method)
        except local.OutOfTime:
            return pa.Table.from_arrays([pa.array([None], pa.int64()) for _ in names], names=names)
        row = [best, *ends, parts, largest, c.full_bfs, c.ball_calls, c.supersteps, *(c.causes.get(k, 0) for k in causes)]
        return pa.Table.from_arrays([pa.array([x], pa.int64()) for x in row], names=names)

    names = ["best", "a", "b", "parts", "largest", "full_bfs", "ball_calls", "supersteps", *(f"c_{k}" for k in causes)]
    rows = g.half_edges.select("src", "dst", F.lit(False).alias("lone")).unionAll(g.vertices.where("deg = 0").select("v", "v", F.lit(True)))
    r = rows.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(run, ", ".join(f"{n} bigint" for n in names)).first()
    if r and r.best is None:
        gave_up = Run(g.name, g.n, -1, (None, None), seconds=time.perf_counter() - began, timed_out=True)
        return g.spark.createDataFrame([(g.name, g.n, g.m, *[None] * 7)], RESULT), gave_up
    done = Run(g.name, g.n, r.best if r else 0, (r.a, r.b) if r else (None, None), r.full_bfs if r else 0, r.ball_calls if r else 0, r.supersteps if r else 0)
    done.seconds = time.perf_counter() - began
    done.components, done.top = (r.parts, r.largest) if r else (0, None)
    if r:
        done.shares = g.spark.createDataFrame([(k, r[f"c_{k}"], 100.0 * r[f"c_{k}"] / g.n) for k in causes if r[f"c_{k}"]], "cause string, vertices bigint, percent double")
    count = r.parts if r else 0
    row = (g.name, g.n, g.m, count, count <= 1, float("inf") if count > 1 else float(done.bound) if g.n else None, done.bound if g.n else None, r.largest if r else None, *done.ends)
    return g.spark.createDataFrame([row], RESULT), done


def metrics_row(g: EdgeGraph, method: str, run: Run) -> DataFrame:
    seconds = None if run.timed_out else run.seconds
    return g.spark.createDataFrame([(g.name, method, run.full_bfs, run.core_ball_calls, run.traversals, run.supersteps, seconds, g.n / run.seconds if seconds else None, run.timed_out)], METRICS)
