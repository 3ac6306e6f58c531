import pytest
from graphs import FIGURES, adjacency, distances, random_graph

from corespan.graph import build_graph
from corespan.operators.blockwise import Blocks, block_distances, blocks_by_range


@pytest.mark.parametrize(("name", "blocks"), [("lattice", 4), ("cycle_odd", 3), ("torus", 1), (17, 5)])
def test_against_plain_search(spark, name, blocks):
    edges = FIGURES[name][0] if isinstance(name, str) else random_graph(name)
    g, adj = build_graph(spark.createDataFrame(edges, "a bigint, b bigint"), parts=2), adjacency(edges)
    root = min(v for v in adj if adj[v])
    dist, rounds = block_distances(g, root, blocks_by_range(g, blocks))
    assert {r.v: r.dist for r in dist.collect()} == distances(adj, root) and rounds >= 1


def test_rounds_follow_borders_not_length(spark):
    edges = [(i, i + 1) for i in range(399)]
    g = build_graph(spark.createDataFrame(edges, "a bigint, b bigint"), parts=2)
    dist, rounds = block_distances(g, 0, blocks_by_range(g, 4))
    assert dist.agg({"dist": "max"}).first()[0] == 399 and rounds <= 5


def test_bounds_spread_by_blocks(spark):
    """Rounds of spreading bounds follow borders, too, not the bound."""
    edges = [(i, i + 1) for i in range(399)] + [(i, i + 2) for i in range(0, 90, 7)]
    g = build_graph(spark.createDataFrame(edges, "a bigint, b bigint"), parts=2)
    seeds = spark.createDataFrame([(0, 3), (200, 40), (201, 60), (390, 99)], "v bigint, start int")
    held = Blocks(g, blocks_by_range(g, 4))
    got, rounds = held.spread(seeds, 95)
    held.close()
    adj = adjacency(edges)
    far = {v: [s + distances(adj, r)[v] for r, s in ((0, 3), (200, 40), (201, 60))] for v in adj}
    want = {v: min(bounds) for v, bounds in far.items() if min(bounds) <= 95}
    assert {r.v: r.ub for r in got.collect()} == want and max(want.values()) == 95 and rounds <= 5
