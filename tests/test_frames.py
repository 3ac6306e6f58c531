"""The table engine against plain search."""

import pytest
from graphs import FIGURES, adjacency, all_ecc, distances, random_graph
from pyspark.sql import functions as F

from corespan.baselines import frames
from corespan.graph import build_graph, induced_subgraph, is_symmetric
from corespan.lineage import settled
from corespan.operators import bfs, components, diameter, local, prune, state, sweep, theory


def frame(spark, edges, isolated=()):
    table = spark.createDataFrame([(a, b) for a, b in edges], "a bigint, b bigint")
    lone = spark.createDataFrame([(v,) for v in isolated], "v bigint") if isolated else None
    return build_graph(table, "test", lone, parts=2), adjacency(edges, isolated)


def pairs(df):
    return {r[0]: r[1] for r in df.collect()}


def test_edges_are_cleaned(spark):
    g, adj = frame(spark, [(1, 2), (2, 1), (1, 2), (3, 3), (None, 4), (5, None), (2, 6)], [9, 2])
    assert (g.n, g.m) == (4, 2) and pairs(g.vertices) == {1: 1, 2: 2, 6: 1, 9: 0}
    assert is_symmetric(g.half_edges).first().unmatched == 0
    part = induced_subgraph(g, spark.createDataFrame([(1,), (2,), (9,)], "v bigint"))
    assert (part.n, part.m) == (3, 1)


@pytest.mark.parametrize("direction", ["push", "pull", "auto"])
def test_bfs(spark, direction):
    g, adj = frame(spark, FIGURES["lattice"][0])
    got = bfs.level_bfs(g, 7, direction=direction)
    want = distances(adj, 7)
    assert pairs(got.dist) == want and got.ecc == max(want.values()) and got.reached == g.n
    assert got.farthest == min(v for v, d in want.items() if d == got.ecc)
    part = bfs.level_bfs(g, 7, max_level=2, direction=direction)
    assert pairs(part.dist) == {v: d for v, d in want.items() if d <= 2}
    two = bfs.level_bfs(g, [0, 29], direction=direction)
    assert pairs(two.dist) == {v: min(distances(adj, 0)[v], distances(adj, 29)[v]) for v in adj}


def test_many_roots_and_bounds(spark):
    g, adj = frame(spark, FIGURES["lattice"][0])
    want = all_ecc(adj)
    got, steps = bfs.multi_root_ecc(g, sorted(adj))
    assert got == want and steps == max(want.values()) + 1
    many = frame(spark, [(i, i + 1) for i in range(80)])[0]
    assert bfs.multi_root_ecc(many, list(range(81)))[0] == {v: max(v, 80 - v) for v in range(81)}
    seeds = spark.createDataFrame([(0, 3), (7, 1)], "v bigint, start int")
    ub = pairs(bfs.spread_bounds(g, seeds, 4)[0])
    assert ub == {v: b for v in adj if (b := min(3 + distances(adj, 0)[v], 1 + distances(adj, 7)[v])) <= 4}


def test_components(spark):
    edges = FIGURES["F7"][0] + [(30 + i, 30 + (i + 1) % 40) for i in range(40)]
    g, adj = frame(spark, edges, [99])
    assert pairs(components.connected_components(g)) == {v: min(distances(adj, v)) for v in adj}


def test_chains(spark):
    for seed in (1, 4, 9, 12):
        g, adj = frame(spark, random_graph(seed))
        src = [(v, x) for v in adj for x in adj[v]]
        import numpy as np

        lg = local.LocalGraph(np.array([a for a, _ in src]), np.array([b for _, b in src]))
        chains = prune.find_chains(g)
        want = {(int(lg.ids[t]), int(lg.ids[e]), h, p) for t, e, h, p in lg.chains()}
        assert {tuple(r) for r in chains.collect()} == want
        gone, kept = prune.prune_chains(g, chains)
        lg_gone, lg_kept = lg.chain_pruned()
        assert {r.v for r in gone.collect()} == set(lg.ids[lg_gone].tolist())
        assert {r.v for r in kept.collect()} == set(lg.ids[lg_kept].tolist())


@pytest.mark.parametrize("name", ["F1", "F2", "F4", "F7", "F8", "F10", "cycle_even", "lattice"])
def test_diameter(spark, name):
    edges, want = FIGURES[name]
    g, adj = frame(spark, edges)
    row, run = diameter.exact_diameter(g, engine="frame")
    r, ecc = row.first(), all_ecc(adj)
    assert r.max_component_diameter == want == max(ecc.values())
    assert ecc[r.endpoint_a] == ecc[r.endpoint_b] == want
    assert abs(run.shares.agg(F.sum("percent")).first()[0] - 100) < 1e-9 and run.shares.where("cause = 'active'").count() == 0
    comps = len({min(distances(adj, v)) for v in adj})
    assert r.components == comps and r.is_connected == (comps == 1) and (r.diameter == want) == (comps == 1)
    if name == "F10":
        assert r.diameter == float("inf") and r.largest_component_diameter == 1


@pytest.mark.parametrize(
    "options",
    [
        {"core_ball": False},
        {"bound_ball": False},
        {"chains": False},
        {"center": "first_id"},
        {"batch": 1, "order": "id"},
        {"ball": "search"},
        {"bound_mode": "full"},
        {"component_cutoff": False, "order": "low_degree"},
        {"direction": "pull"},
    ],
    ids=str,
)
def test_options(spark, options):
    g, adj = frame(spark, random_graph(17) + [(40, 41), (41, 42)], [50])
    row, _ = diameter.exact_diameter(g, engine="frame", **options)
    assert row.first().max_component_diameter == max(all_ecc(adj).values())


def test_local_engine_and_methods(spark):
    g, adj = frame(spark, FIGURES["F10"][0], [50])
    want = max(all_ecc(adj).values())
    for method in ("core_first", "all_pairs", "fringe_descent", "upper_bound_sweep", "interval_bounds"):
        r = diameter.exact_diameter(g, engine="local", method=method)[0].first()
        assert (r.max_component_diameter, r.largest_component_diameter, r.components) == (want, 1, 3)
    assert pairs(diameter.eccentricities(g)) == pairs(diameter.eccentricities(g, engine="frame", wave=5)) == all_ecc(adj)


def test_edge_cases(spark):
    none = frame(spark, [])[0]
    assert diameter.exact_diameter(none)[0].first().diameter is None
    lone, _ = frame(spark, [], [7])
    for engine in ("frame", "local", "whole"):
        r = diameter.exact_diameter(lone, engine=engine)[0].first()
        assert (r.diameter, r.endpoint_a, r.is_connected) == (0.0, 7, True)


def test_resume(spark, tmp_path):
    g, adj = frame(spark, FIGURES["cycle_odd"][0])
    folder = str(tmp_path / "run")
    first = diameter.core_first_frames(g, local.Options(batch=2), budget=0.0, resume=folder)
    whole = diameter.core_first_frames(g, local.Options(batch=2), resume=folder)
    again = diameter.core_first_frames(g, local.Options(batch=2), resume=folder)
    assert first.timed_out and whole.bound == again.bound == 5 and again.full_bfs == whole.full_bfs


def test_plans(spark):
    g, _ = frame(spark, FIGURES["lattice"][0])
    front = spark.createDataFrame([(7,)], "v bigint")
    plan = bfs.expand_frontier(g, front, 1)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "InMemoryTableScan" in plan
    s = sweep.double_sweep(g)
    frames = state.initial_state(g, s.from_center.dist, None, None)
    with_ball = frames.where(state.is_active(s.bound, True))._jdf.queryExecution().optimizedPlan().toString()
    without = frames.where(state.is_active(s.bound, False))._jdf.queryExecution().optimizedPlan().toString()
    assert with_ball.count("Join") == without.count("Join")  # the ball is a filter


def test_half_edges_stay_where_they_are(spark, monkeypatch):
    """A frontier too large to broadcast is dealt out; the half-edges, hubs in pieces, are not."""
    monkeypatch.setattr("corespan.graph.BROADCAST_ROWS", 0)
    edges = [(0, i) for i in range(1, 40)] + [(i, i + 100) for i in range(1, 40)]
    table = spark.createDataFrame(edges, "a bigint, b bigint")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    for hub_degree in (1000, 7):
        g, adj = build_graph(table, "star", parts=parts, hub_degree=hub_degree), adjacency(edges)
        assert (g.n, g.m) == (79, 78) and (g.hubs is None) == (hub_degree == 1000)
        if g.hubs is not None:
            assert g.half_edges.where("src = 0").select("piece").distinct().count() == 6
            assert g.half_edges.groupBy("src", "piece").count().agg(F.max("count")).first()[0] < 20
        front = settled(spark.createDataFrame([(0,), (3,)], "v bigint"), "front")
        plan = plan_nodes(spark, bfs.around(g, front.withColumnRenamed("v", "src"), 2))
        assert plan.count("Exchange") == 1 and any("Scan In-memory" in x or "InMemoryTableScan" in x for x in plan)
        assert pairs(bfs.level_bfs(g, 5).dist) == distances(adj, 5)
        assert bfs.multi_root_ecc(g, [0, 5, 101])[0] == {v: max(distances(adj, v).values()) for v in (0, 5, 101)}


def plan_nodes(spark, df):
    """Names of the plan's nodes, without those of how cached tables came about."""

    def walk(node):
        yield node.nodeName()
        for i in range(node.children().size()):
            yield from walk(node.children().apply(i))

    spark.conf.set("spark.sql.adaptive.enabled", "false")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        return list(walk(df._jdf.queryExecution().executedPlan()))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


@pytest.mark.parametrize("seed", [3, 21])
@pytest.mark.parametrize("engine", ["frame", "block"])
def test_components_of_all_kinds(spark, seed, engine):
    """Each component has a ball of its own, and the largest its own diameter: here it is not
    the one with the longest path."""
    edges = random_graph(seed) + [(100 + i, 101 + i) for i in range(12)] + [(200, 201), (300, 301), (301, 302), (302, 300)]
    g, adj = frame(spark, edges, [400, 401])
    ecc = all_ecc(adj)
    comps = {}
    for v in adj:
        comps.setdefault(min(distances(adj, v)), []).append(v)
    most = max(map(len, comps.values()))
    row, run = diameter.exact_diameter(g, engine=engine, batch=4)
    r = row.first()
    assert r.max_component_diameter == max(ecc.values()) == ecc[r.endpoint_a] == ecc[r.endpoint_b]
    assert r.largest_component_diameter == max(ecc[v] for vs in comps.values() if len(vs) == most for v in vs)
    assert r.components == len(comps) and abs(run.shares.agg(F.sum("percent")).first()[0] - 100) < 1e-9
    assert run.shares.where("cause = 'active'").count() == 0


@pytest.mark.parametrize("name", ["lattice", "torus", "cycle_even"])
def test_block_engine(spark, name):
    edges, want = FIGURES[name]
    g, _ = frame(spark, edges)
    row, run = diameter.exact_diameter(g, engine="block", batch=8, bound_mode="full" if name == "torus" else "ball")
    assert row.first().max_component_diameter == want and run.shares.where("cause = 'active'").count() == 0


def test_roots_left_open_are_dealt_out(spark, monkeypatch):
    """Eccentricities where bounds settle some roots, lanes the others, or lanes all."""
    monkeypatch.setattr(diameter, "LANE_WORK", 1500)
    edges = [(i, (i + 1) % 40) for i in range(40)] + [(i, 90 + i) for i in range(5)] + [(200, 201)]
    g, adj = frame(spark, edges, [300])
    want = all_ecc(adj)
    for lanes in (None, 3):
        assert {r.v: r.ecc for r in diameter.eccentricities(g, engine="local", lanes=lanes).collect()} == want


def test_methods_at_any_size(spark, monkeypatch):
    """Components beyond a task go to the tables, whatever the method."""
    monkeypatch.setattr(diameter, "LOCAL_HALF_EDGES", 4)
    g, _ = frame(spark, FIGURES["F1"][0])
    monkeypatch.setattr(frames, "exact_diameter", lambda g, engine, f=diameter.exact_diameter: f(g, engine=engine))
    assert [frames.at_any_size(g, m).bound for m in ("core_first", "upper_bound_sweep")] == [2, 2]


def test_waves_side_by_side(spark, monkeypatch):
    """Several waves at a time, each vertex with an edge in one of them, isolated ones in none."""
    searched, want = [], [(0, 1), (2, 3), (4, 5), (6, 7), (8,)]
    monkeypatch.setattr(bfs, "SIDE", 2)
    monkeypatch.setattr(bfs, "multi_root_ecc", lambda g, roots: (searched.append(tuple(roots)), (dict.fromkeys(roots, 1), 1))[1])
    g, _ = frame(spark, [(i, i + 1) for i in range(8)], [20, 21])
    got = pairs(diameter.eccentricities(g, engine="frame", wave=2))
    assert sorted(searched) == want and got == dict.fromkeys(range(9), 1) | {20: 0, 21: 0}


@pytest.mark.parametrize("engine", ["frame", "block"])
def test_open_vertices_are_dealt_out_in_lanes(spark, engine, monkeypatch):
    """Many vertices that balls don't take out need few waves, not one for each 64 of them."""
    edges = [(10 * c + i, 10 * c + (i + 1) % 5) for c in range(160) for i in range(5)] + [(2000, 2001)]
    g, adj = frame(spark, edges, [3000])
    waves = []
    for kind in (diameter.Wave, diameter.BlockWave, diameter.LaneWave):
        monkeypatch.setattr(kind, "__init__", lambda self, *a, begin=kind.__init__: (waves.append(type(self).__name__), begin(self, *a))[1])
    row, run = diameter.exact_diameter(g, engine=engine)
    assert row.first().max_component_diameter == run.bound == 2 and run.components == 162
    assert len(waves) <= 3 and waves[-1] == "LaneWave"
    searched = {r.cause: r.vertices for r in run.shares.collect()}
    assert "active" not in searched and sum(searched.values()) == g.n


def test_all_pairs_by_waves(spark):
    g, adj = frame(spark, FIGURES["lattice"][0] + [(100, 101 + i) for i in range(70)], [500])
    want = {(a, b): d for a in adj for b, d in distances(adj, a).items()}
    got = theory.all_pairs_frame(g, wave=80).collect()
    assert {(r.a, r.b): r.d for r in got} == want and len(got) == len(want)


def test_whole_ends_with_its_budget(spark):
    g, _ = frame(spark, FIGURES["lattice"][0], [99])
    row, run = diameter.exact_diameter(g, engine="whole", budget=-1.0)
    assert run.timed_out and row.first().max_component_diameter is None and row.first().n == g.n
    for method in ("core_first", "fringe_descent"):
        row, run = diameter.exact_diameter(g, engine="whole", method=method, budget=600.0)
        assert not run.timed_out and row.first().max_component_diameter == 9


def test_measured_beyond_one_task(spark, monkeypatch):
    """A graph too large for a task is measured on tables; runs can end with a budget there, too."""
    from corespan.plans import queries

    g = frame(spark, FIGURES["F15"][0])[0]
    monkeypatch.setattr(diameter, "LOCAL_HALF_EDGES", 10)
    for name in ("core_first", "bound_balls_only", "upper_bound_sweep"):
        run = queries.measured_run(g, **queries.VARIANTS[name])
        assert run.bound == 5 and run.seconds > 0 and not run.timed_out, name
    for name in ("fringe_descent", "interval_bounds"):
        assert queries.measured_run(g, 1e-9, **queries.VARIANTS[name]).timed_out, name


def test_twins_are_searched_once(spark, monkeypatch):
    """Vertices with the same neighbours have the same eccentricity."""
    edges = [(0, i) for i in range(10, 40)] + [(0, 1), (1, 2), (2, 3), (1, 4), (4, 3), (50, 51), (50, 52)]
    g, adj = frame(spark, edges, [99])
    found = pairs(bfs.twins(g, g.vertices.where("deg > 0")))
    assert found == {v: min(x for x in adj if adj[x] == adj[v]) for v in adj if adj[v]}
    searched, plain = [], bfs.multi_root_ecc
    monkeypatch.setattr(bfs, "multi_root_ecc", lambda g, roots: searched.extend(roots) or plain(g, roots))
    assert pairs(diameter.eccentricities(g, engine="frame")) == all_ecc(adj)
    assert sorted(searched) == sorted({*found.values()})
    searched.clear()
    assert frames.fringe_descent(g).bound == 4 and len(searched) < 10


def test_waves_side_by_side_share_the_broadcast(spark, monkeypatch):
    """The driver holds what all of them broadcast at once."""
    g, adj = frame(spark, FIGURES["F15"][0])
    limits, plain = [], bfs.around
    monkeypatch.setattr(bfs, "around", lambda g, front, rows, most=bfs.BROADCAST_ROWS: limits.append(most) or plain(g, front, rows, most))
    bfs.multi_root_ecc(g, sorted(adj))
    assert limits and max(limits) * bfs.SIDE * 24 * 4 < 64e6
    monkeypatch.setattr(bfs, "WAVE_BROADCAST_ROWS", 0)
    assert bfs.multi_root_ecc(g, sorted(adj))[0] == all_ecc(adj)


def test_graphs_are_packed_once(spark, monkeypatch):
    """Waves in lanes read what was packed before, of the roots' components only, cut in pieces."""
    monkeypatch.setattr(diameter, "PIECE", 50)
    monkeypatch.setattr(diameter, "LANE_WORK", 2)
    g, adj = frame(spark, FIGURES["F15"][0] + [(20 + i, 20 + (i + 1) % 7) for i in range(7)] + [(50, 51)])
    comps = settled(components.connected_components(g), "comps")
    graphs, made = diameter.packed(diameter.component_half_edges(g, comps)), []
    monkeypatch.setattr(diameter, "packed", lambda half: made.append(half))
    for roots in ([0, 3, 8], [20, 23, 5, 50]):
        assert diameter.LaneWave(g, comps, roots, graphs).ecc == {v: all_ecc(adj)[v] for v in roots}
    assert not made
