"""Small graphs with known answers, and a plain search to check against."""

import random
from collections import deque

FIGURES = {
    "F1": ([(0, 1), (0, 2), (0, 3), (1, 3), (2, 3)], 2),
    "F2": ([(0, 1), (0, 2), (0, 3), (0, 4), (1, 5), (5, 6), (6, 7), (2, 8)], 6),
    "F4": ([(0, 1), (1, 2), (2, 3), (2, 4), (3, 5), (4, 5), (5, 6), (5, 7), (3, 7)], 5),
    "F7": ([(i, i + 1) for i in range(9)] + [(20, 21), (20, 22), (20, 23), (20, 24)], 9),
    "F8": ([(0, 1 + 4 * k) for k in range(3)] + [(1 + 4 * k + i, 2 + 4 * k + i) for k in range(3) for i in range(3)], 8),
    "F9": ([(0, i) for i in range(1, 6)], 2),
    "F10": ([(i, i + 1) for i in range(5)] + [(10 + a, 10 + b) for a in range(8) for b in range(a)], 5),
    "F15": ([(0, 1), (1, 2), (2, 0), (0, 3), (0, 4), (4, 5), (0, 6), (6, 7), (7, 8)], 5),
    "cycle_odd": ([(i, (i + 1) % 11) for i in range(11)], 5),
    "cycle_even": ([(i, (i + 1) % 12) for i in range(12)], 6),
    "torus": ([(5 * r + c, 5 * ((r + 1) % 4) + c) for r in range(4) for c in range(5)] + [(5 * r + c, 5 * r + (c + 1) % 5) for r in range(4) for c in range(5)], 4),
    "lattice": ([(6 * r + c, 6 * (r + 1) + c) for r in range(4) for c in range(6)] + [(6 * r + c, 6 * r + c + 1) for r in range(5) for c in range(5)], 9),
    "tree": ([(i, 2 * i + k) for i in range(1, 16) for k in (0, 1)], 8),
    "complete": ([(a, b) for a in range(7) for b in range(a)], 1),
    "edge": ([(0, 1)], 1),
}


def adjacency(edges, isolated=()):
    adj = {v: set() for v in isolated}
    for a, b in edges:
        if a != b and a is not None and b is not None:
            adj.setdefault(a, set()).add(b)
            adj.setdefault(b, set()).add(a)
    return adj


def distances(adj, root):
    dist, todo = {root: 0}, deque([root])
    while todo:
        v = todo.popleft()
        for x in adj[v]:
            if x not in dist:
                dist[x] = dist[v] + 1
                todo.append(x)
    return dist


def all_ecc(adj):
    return {v: max(distances(adj, v).values()) for v in adj}


def random_graph(seed):
    rng = random.Random(seed)
    n = rng.randint(2, 26)
    kind = rng.random()
    if kind < 0.3:  # trees with chains
        edges = [(v, rng.randrange(max(0, v - 3), v)) for v in range(1, n)]
    else:
        edges = [(rng.randrange(n), rng.randrange(n)) for _ in range(rng.randint(1, int(1.6 * n) + 1))]
    return edges
