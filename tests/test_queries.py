"""Queries against their SQL on the smallest tables, a selection that is quick to run."""

import os

import duckdb
import pytest
from graphs import adjacency, distances

from corespan.baselines import frames
from corespan.functions import metrics
from corespan.operators import components, diameter
from corespan.operators.diameter import Run
from corespan.graph import build_graph
from corespan.plans import queries, sql_surface
from corespan.sources import builders

SF = "/root/testdata/sf0.001"
#: Beside their SQL on the smallest tables; a selection by default, all with CORESPAN_ALL=1.
SOME = (
    "graph_profile_page_links", "half_edges_doc_hub", "bfs_levels_auto", "bfs_partial", "spread_bounds", "wave_bounds", "eccentricities_conv_comb", "eccentricities_in_lanes", "multi_root_ecc", "radius_center_page_links", "theorem_checks", "induced_subgraph",
    "double_sweep_cust_part", "core_ball_page_links", "chains_page_links", "chain_survivors_conv_comb", "chain_survivors_page_links", "bound_ball_extended", "tree_components", "exact_diameter_near_dup", "exact_diameter_rmat_keys", "exact_diameter_no_chains",
    "exact_diameter_whole_part_grid", "exact_diameter_frame_page_links", "exact_diameter_frame_full_bounds", "exact_diameter_block_part_grid", "largest_component_diameter", "fringe_descent_frame", "all_pairs_sql", "bfs_sql", "approx_double_sweep_gap", "bound_balls_only_page_links",
    "exact_diameter_event_paths", "upper_bound_sweep_page_links", "pruning_shares", "ablation_agreement", "threshold_sweep", "graph_profile_eccentric_part_grid", "geo_mean_speedup", "cube_report", "edges_interval_join", "edges_asof_events", "session_graphs", "window_diameters", "stream_degree_state", "udtf_graph_diameter",
)
if os.environ.get("CORESPAN_ALL"):
    SOME = tuple(queries.ORACLES)


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in os.listdir(SF):
        c.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return c


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, con, name):
    got = queries.QUERIES[name](spark, SF)
    cols = sorted(got.columns)
    cur = con.execute(queries.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    want = sorted(str(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())
    assert sorted(str(tuple(r[c] for c in cols)) for r in got.collect()) == want


def test_frame_baselines_agree(spark):
    g = builders.load(spark, SF, "geo_tree", 2)
    part = builders.load(spark, SF, "doc_hub", 2)
    want = 4
    assert frames.upper_bound_sweep(g).bound == want
    assert frames.fringe_descent(part).bound == want
    assert frames.approx_double_sweep(part, 2) <= want


def test_measures(spark):
    assert metrics.throughput(10, 2.0) == 5 and metrics.throughput(10, None) is None
    assert metrics.time_runs(lambda: None, 3)["timed_out"] is False
    assert metrics.time_runs(lambda: None, 3, budget=-1.0)["median"] is None
    assert metrics.batch_redundancy(Run("g", 1, 1, (0, 0), 3), Run("g", 1, 1, (0, 0), 5)) == 2
    assert metrics.estimate_gap(4, 3) == 1


def test_nearest_neighbours_by_blocks(spark, con, monkeypatch):
    """Blocks of vectors give the edges that the SQL gives, whatever their number."""
    monkeypatch.setattr(builders, "KNN_BLOCK", 150)
    got = builders.BUILDERS["knn_graph"].edges(spark, SF)
    want = con.execute(builders.BUILDERS["knn_graph"].sql).fetchall()
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)


def test_speedups_read_a_table(spark):
    assert [f.rsplit("/", 1)[1] for f in queries.QUERIES["geo_mean_speedup"](spark, SF).inputFiles()] == ["orders.parquet"]


def test_all_pairs_by_sql_walks_one_leaf_of_a_hub(spark, monkeypatch):
    """Two hubs with leaves, a lone edge, an isolated vertex; the recursion sees one leaf of each."""
    edges = [(0, 1), *[(0, v) for v in range(10, 40)], *[(1, v) for v in range(50, 90)], (100, 101)]
    g = build_graph(spark.createDataFrame(edges, "a bigint, b bigint"), "leaves", spark.createDataFrame([(200,)], "v bigint"), 2)
    walked, plain = [], sql_surface.walk_view
    monkeypatch.setattr(sql_surface, "walk_view", lambda *a: walked.append(plain(*a)) or walked[-1])
    adj = adjacency(edges, [200])
    want = {(a, b, d) for a in adj for b, d in distances(adj, a).items()}
    got = [tuple(r) for r in sql_surface.all_pairs_sql(g).collect()]
    assert len(got) == len(want) and set(got) == want
    assert walked[0].count() == 4 * 4 + 2 * 2 + 1


def test_searches_of_a_large_component_are_dealt_out(spark, monkeypatch):
    monkeypatch.setattr(diameter, "LANE_WORK", 1000)
    g = builders.load(spark, SF, "part_grid", 2)
    with_sizes = {m: diameter.exact_diameter(g, engine="local", method=m)[1] for m in ("all_pairs", "fringe_descent")}
    want = diameter.exact_diameter(g, engine="local")[1]
    assert {r.bound for r in with_sizes.values()} == {want.bound} and {r.components for r in with_sizes.values()} == {1}
    assert with_sizes["all_pairs"].full_bfs == g.n and with_sizes["fringe_descent"].full_bfs < g.n


def test_components_in_one_task_and_by_rounds(spark, monkeypatch):
    g = builders.load(spark, SF, "near_dup", 2)
    one = {tuple(r) for r in components.connected_components(g).collect()}
    monkeypatch.setattr(components, "TASK_HALF_EDGES", 0)
    assert one == {tuple(r) for r in components.connected_components(g).collect()} and len(one) == g.n
