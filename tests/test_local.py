"""The in-task methods against plain search, over all their options."""

import itertools

import numpy as np
import pytest
from graphs import FIGURES, adjacency, all_ecc, distances, random_graph

from corespan.operators import local as L


def graph(edges, isolated=()):
    adj = adjacency(edges, isolated)
    src = np.array([v for v in adj for _ in adj[v]], dtype=np.int64)
    dst = np.array([x for v in adj for x in adj[v]], dtype=np.int64)
    return L.LocalGraph(src, dst, np.array(list(isolated), dtype=np.int64)), adj


@pytest.mark.parametrize("name", FIGURES)
def test_figures(name):
    edges, want = FIGURES[name]
    g, adj = graph(edges)
    assert L.core_first(g)[0] == want == max(all_ecc(adj).values())


@pytest.mark.parametrize(
    "o",
    [
        L.Options(center=c, core_ball=b, chains=h, bound_ball=d, batch=k, order=r, seed=s)
        for c, b, h, d in itertools.product(("max_degree", "first_id"), (True, False), (True, False), (True, False))
        for k, r, s in ((1, "random", 1), (4, "id", 1), (64, "random", 2), (1, "ub", 1), (4, "low_degree", 1))
    ],
    ids=str,
)
def test_every_option_gives_the_exact_value(o):
    for seed in range(40):
        g, adj = graph(random_graph(seed))
        if not g.n:
            continue
        want = all_ecc(adj)
        got, ends, c = L.core_first(g, o)
        assert got == max(want.values()), seed
        assert want[ends[0]] == want[ends[1]] == got
        assert sum(c.causes.values()) == g.n
        assert 1 <= c.full_bfs <= g.n


def test_baselines_agree():
    for seed in range(200):
        g, adj = graph(random_graph(seed))
        if not g.n:
            continue
        want = max(all_ecc(adj).values())
        assert L.all_pairs(g)[0] == L.upper_bound_sweep(g)[0] == L.interval_bounds(g)[0] == want
        if len(set(g.component_labels())) == 1:
            assert L.fringe_descent(g)[0] == want


def test_eccentricities_of_many_roots():
    for seed in range(60):
        g, adj = graph(random_graph(seed))
        assert dict(zip(g.ids.tolist(), g.all_ecc().tolist())) == all_ecc(adj)


def test_chain_rule_matches_its_definition():
    """A tip goes if an end's chain that is longer, or as long with a smaller tip, reaches it;
    everything within a chain's length of its end goes, kept tips apart."""
    for seed in range(300):
        g, adj = graph(random_graph(seed))
        ecc = {v: e for v, e in zip(g.ids.tolist(), g.all_ecc().tolist())}
        gone, kept = g.chain_pruned()
        assert not (gone & kept).any()
        for v in np.flatnonzero(gone):  # some kept tip of the component is as eccentric
            comp = np.flatnonzero(g.distances([v]) != L.UNSEEN)
            assert max((ecc[int(g.ids[k])] for k in comp if kept[k]), default=-1) >= ecc[int(g.ids[v])]


def test_component_by_component():
    for seed in range(200):
        g, adj = graph(random_graph(seed) + [(100, 101), (102, 103), (103, 104)], [200])
        want = all_ecc(adj)
        value, ends, c, parts, largest = L.core_first_parts(g)
        comps = {}
        for v in adj:
            comps.setdefault(min(distances(adj, v)), []).append(v)
        assert value == max(want.values()) == want[ends[0]] == want[ends[1]] and parts == len(comps)
        most = max(map(len, comps.values()))
        assert largest == max(max(want[v] for v in vs) for vs in comps.values() if len(vs) == most)
        assert sum(c.causes.values()) == g.n


def test_isolated_vertices_only():
    g, _ = graph([], [3, 4])
    value, ends, c = L.core_first(g)
    assert (value, ends, c.causes) == (0, (3, 3), {"degree_0": 2})


def test_isolated_and_edge():
    g, _ = graph([(0, 1)], [5, 6, 7, 8, 9])
    value, _, c = L.core_first(g)
    assert value == 1 and c.causes["degree_0"] == 5


def test_upper_bounds_hold():
    for seed in range(100):
        g, adj = graph(random_graph(seed))
        if not g.n:
            continue
        ecc = g.all_ecc()
        x = int(ecc.argmin())
        ub = np.full(g.n, L.UNSEEN, dtype=np.int64)
        ub[x] = ecc[x]
        bound = int(ecc.max())
        g.spread(ub, np.array([x]), bound)
        assert (ub >= np.minimum(ecc, ub)).all() and (ecc[ub <= bound] <= ub[ub <= bound]).all()


def test_a_core_ball_of_full_radius_would_be_wrong():
    edges, want = FIGURES["F2"]
    g, _ = graph(edges)
    dist = g.distances([g.center()])
    assert (dist <= 6).all() and (dist <= 3).sum() < g.n and L.core_first(g)[0] == want


def lattice_half_edges(w, h):
    at = np.arange(w * h).reshape(h, w)
    a, b = np.r_[at[:, :-1].ravel(), at[:-1].ravel()], np.r_[at[:, 1:].ravel(), at[1:].ravel()]
    return np.r_[a, b], np.r_[b, a]


def test_bounds_settle_a_lattice(monkeypatch):
    """A few searches settle every eccentricity of a lattice: none is left for 64 at a time."""
    g = L.LocalGraph(*lattice_half_edges(30, 20))
    want = g.all_ecc()
    searches = []
    monkeypatch.setattr(L.LocalGraph, "distances", lambda self, roots, *a, plain=L.LocalGraph.distances: (searches.append(1), plain(self, roots, *a))[1])
    assert (g.bounded_ecc(np.arange(g.n)) == want).all() and len(searches) < 30


def test_a_cycle_takes_two_searches():
    for n in (11, 12):
        at = np.arange(n)
        value, _, c = L.core_first(L.LocalGraph(np.r_[at, (at + 1) % n], np.r_[(at + 1) % n, at]))
        assert value == n // 2 and c.full_bfs == 2


def test_searches_by_bits_look_at_the_front_only():
    """Low degrees (neighbours as columns), hubs (by lists) and dense fronts give plain distances."""
    long = [(i, i + 1) for i in range(300)] + [(i, i + 7) for i in range(0, 290, 11)]
    for edges in (long, [*long, *[(0, 1000 + i) for i in range(60)]], *(random_graph(s) for s in range(30))):
        g, adj = graph(edges)
        ecc = all_ecc(adj)
        want = np.array([ecc[v] for v in g.ids.tolist()])
        assert (g.all_ecc() == want).all()
        roots = g.near_together(np.arange(g.n))
        assert sorted(roots.tolist()) == list(range(g.n))
        far = distances(adj, int(g.ids[roots[0]]))
        found = {int(g.ids[v]): level for level, front, bits in g.levels(roots[:64]) for v, b in zip(front, bits, strict=True) if int(b) & 1}
        assert found == far


def test_another_centre_where_much_lies_outside_the_ball(monkeypatch):
    """The first vertex of a lattice lies at its corner: its ball leaves about half of it."""
    w = 30
    edges = [(w * r + c, w * r + c + 1) for r in range(w) for c in range(w - 1)] + [(w * r + c, w * r + c + w) for r in range(w - 1) for c in range(w)]
    g, adj = graph(edges)
    o = L.Options(center="first_id", bound_ball=False, chains=False)
    plain = L.core_first(g, o)
    monkeypatch.setattr(L, "RECENTRE", 10)
    value, ends, c = L.core_first(g, o)
    assert value == plain[0] == 58 and max(distances(adj, ends[0]).values()) == 58
    assert c.full_bfs < plain[2].full_bfs / 4
    for seed in range(60):
        g, adj = graph(random_graph(seed))
        monkeypatch.setattr(L, "RECENTRE", 0)
        if g.n:
            got, ends, c = L.core_first(g)
            assert got == max(all_ecc(adj).values()) and sum(c.causes.values()) == g.n


def triangulated(w):
    at = np.arange(w * w).reshape(w, w)
    pairs = [(at[:, :-1], at[:, 1:]), (at[:-1], at[1:]), (at[:-1, :-1], at[1:, 1:])]
    a, b = (np.concatenate([p[i].ravel() for p in pairs]) for i in (0, 1))
    return np.r_[a, b], np.r_[b, a]


def test_bounds_settle_a_triangulated_lattice():
    """Its centres form a diagonal, which bounds by eccentricities alone leave open."""
    g = L.LocalGraph(*triangulated(60))
    got = g.bounded_ecc(np.arange(g.n))
    want = g.all_ecc()
    assert (got < 0).sum() < 30 and (got[got >= 0] == want[got >= 0]).all()
    for seed in range(60):
        g, adj = graph(random_graph(seed), [100])
        got = g.bounded_ecc(np.arange(g.n))
        assert all(e in (-1, max(distances(adj, v).values())) for v, e in zip(g.ids.tolist(), got.tolist(), strict=True))


def test_a_graph_is_built_in_little_memory():
    import tracemalloc

    src, dst = triangulated(200)
    tracemalloc.start()
    g = L.LocalGraph(src, dst)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 36 * len(g.to), peak / len(g.to)
    assert len(np.unique(g.component_labels())) == 1


def test_a_packed_graph_is_the_same():
    for seed in range(30):
        g, adj = graph(random_graph(seed), [100, 101])
        data = g.packed()
        same = L.LocalGraph.unpacked(data)
        assert len(data) == 16 + 12 * g.n + 4 * len(g.to)
        assert (same.ids == g.ids).all() and (same.to == g.to).all() and (same.at == g.at).all()
        assert (same.all_ecc() == g.all_ecc()).all()
