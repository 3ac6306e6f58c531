"""The neighbour graph of one block of vectors, in a task: NN-descent and its greedy search.

The graph starts from brute force in leaves of random projection trees.  Each round then
introduces the neighbours (in both directions) of every node to each other, pairs with a new
link only, and a node takes over those that are nearer than what it has.  A search starts at
the best of a sample of nodes and repeatedly looks at the neighbours of the best nodes not
looked at yet, keeping a fixed number of best nodes, until nothing new is found.

Leaves and introductions take distances in double precision about the middle of each group;
searches square differences, so close vectors are told apart however far from the origin.
"""

from __future__ import annotations

import numpy as np

#: Bytes of a gathered group of vectors, and pairs held before they are merged.
GATHERED, HELD = 2 << 20, 1_500_000


def within(x: np.ndarray) -> np.ndarray:
    """Squared distances in each group of x (groups, members, components)."""
    x = x.astype(np.float64)
    x -= x.mean(1, keepdims=True)
    sq = np.einsum("gmd,gmd->gm", x, x)
    d = np.matmul(x, x.transpose(0, 2, 1))
    d *= -2
    d += sq[:, :, None]
    d += sq[:, None, :]
    return np.maximum(d, 0, out=d)


def merged(ids: np.ndarray, d: np.ndarray, new: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k nearest different ones of each row; one that is there twice keeps its first place's
    flag.  -1: none."""
    order = np.argsort(ids, axis=1, kind="stable")
    ids, d, new = (np.take_along_axis(x, order, 1) for x in (ids, d, new))
    d[:, 1:][ids[:, 1:] == ids[:, :-1]] = np.inf
    if ids.shape[1] > k:
        order = np.argpartition(d, k - 1, axis=1)[:, :k]
        ids, d, new = (np.take_along_axis(x, order, 1) for x in (ids, d, new))
    ids[np.isinf(d)] = -1
    return ids, d, new


def leaves(v: np.ndarray, size: int, rng: np.random.Generator) -> np.ndarray:
    """Leaves of one random projection tree of equal depth, as rows of nodes; leaves of one
    node less than others repeat their last."""
    n = len(v)
    depth = max(0, int(np.ceil(np.log2(n / size))))
    parts = [np.arange(n)]
    for _ in range(depth):
        side = v @ rng.standard_normal(v.shape[1]).astype(v.dtype)
        halves = []
        for p in parts:
            order = p[np.argpartition(side[p], len(p) // 2)]
            halves += [order[: len(p) // 2], order[len(p) // 2 :]]
        parts = halves
    widest = max(map(len, parts))
    return np.array([np.r_[p, np.repeat(p[-1:], widest - len(p))] for p in parts])


class Lists:
    """The nearest nodes known of each node, at most ``k``."""

    def __init__(self, n: int, k: int):
        self.k = k
        self.ids = np.full((n, k), -1, np.int32)
        self.d = np.full((n, k), np.inf)
        self.new = np.zeros((n, k), bool)

    def offer(self, node: np.ndarray, other: np.ndarray, d: np.ndarray) -> None:
        """Merges pairs into the lists of their nodes."""
        order = np.lexsort((d, node))
        node, other, d = node[order], other[order], d[order]
        first = np.r_[True, node[1:] != node[:-1]]
        rank = np.arange(len(node)) - np.flatnonzero(first)[np.cumsum(first) - 1]
        again = np.r_[False, (node[1:] == node[:-1]) & (other[1:] == other[:-1])]  # met at two centres
        fine = (rank < 2 * self.k) & ~again
        row = (np.cumsum(first) - 1)[fine]
        who = node[first]
        for a in range(0, len(who), 20_000):
            here = slice(*np.searchsorted(row, [a, a + 20_000]))
            own = who[a : a + 20_000]
            wide = int(rank[fine][here].max()) + 1
            ids, dist = np.full((len(own), wide), -1, np.int32), np.full((len(own), wide), np.inf)
            at = row[here] - a, rank[fine][here]
            ids[at], dist[at] = other[fine][here], d[fine][here]
            flags = np.concatenate([self.new[own], np.ones((len(own), wide), bool)], 1)
            self.ids[own], self.d[own], self.new[own] = merged(np.concatenate([self.ids[own], ids], 1), np.concatenate([self.d[own], dist], 1), flags, self.k)


def reverse(ids: np.ndarray, d: np.ndarray, most: int) -> np.ndarray:
    """For each node the ``most`` nearest nodes that it is a neighbour of; -1: none."""
    row, col = np.nonzero(ids >= 0)
    other, dist = ids[row, col], d[row, col]
    order = np.lexsort((dist, other))
    row, other = row[order], other[order]
    count = np.bincount(other, minlength=len(ids))
    rank = np.arange(len(other)) - np.repeat(np.cumsum(count) - count, count)
    out = np.full((len(ids), most), -1, np.int32)
    fine = rank < most
    out[other[fine], rank[fine]] = row[fine]
    return out


def graph(v: np.ndarray, k: int, members: int, rounds: int, trees: int, leaf: int, settled: float, seed: int = 3) -> Lists:
    """The k nearest others found of each row of v, all different."""
    n, rng = len(v), np.random.default_rng(seed)
    lists = Lists(n, min(k, max(1, n - 1)))
    if n < 2:
        return lists
    k = lists.k
    for _ in range(trees if n > leaf else 1):
        rows = leaves(v, leaf, rng)
        m = rows.shape[1]
        for a in range(0, len(rows), step := max(1, GATHERED // (8 * m * max(m, v.shape[1])))):
            r = rows[a : a + step]
            d = within(v[r])
            d[:, np.arange(m), np.arange(m)] = np.inf
            d[:, :, 1:][np.broadcast_to((r[:, 1:] == r[:, :-1])[:, None], (len(r), m, m - 1))] = np.inf  # the repeated one
            top = np.argpartition(d, k - 1, axis=2)[:, :, :k] if m > k else np.broadcast_to(np.arange(m), d.shape)
            near, ids = np.take_along_axis(d, top, 2).reshape(len(r) * m, -1), np.take_along_axis(np.broadcast_to(r[:, None], d.shape), top, 2).reshape(len(r) * m, -1)
            own = r.ravel()
            once = np.unique(own, return_index=True)[1]
            own, near, ids = own[once], near[once], ids[once].astype(np.int32)
            ids[(ids == own[:, None]) | np.isinf(near)] = -1
            near[ids < 0] = np.inf
            flags = np.concatenate([lists.new[own], np.ones(ids.shape, bool)], 1)
            lists.ids[own], lists.d[own], lists.new[own] = merged(np.concatenate([lists.ids[own], ids], 1), np.concatenate([lists.d[own], near], 1), flags, k)

    for _ in range(rounds):
        if n <= k + 1:
            break
        changed = descend(v, lists, members, rng)
        if changed <= settled * k * n:
            break
    return lists


def descend(v: np.ndarray, lists: Lists, members: int, rng: np.random.Generator) -> int:
    """One round of introductions; how many links are new after it."""
    n, k = lists.ids.shape
    # members of a centre: its links and those that link to it, those of the last round first
    # (one integer: centre, whether it is old, a random number, member)
    bits = np.uint64(max(1, int(n - 1).bit_length()))
    there = lists.ids >= 0
    row, other = np.nonzero(there)[0].astype(np.uint64), lists.ids[there].astype(np.uint64)
    old = (~lists.new[there]).astype(np.uint64) << (np.uint64(63) - bits)
    key = np.concatenate([row << (np.uint64(64) - bits) | other | old, other << (np.uint64(64) - bits) | row | old])
    del row, other, old, there
    key |= rng.integers(0, 1 << (63 - 2 * int(bits)), len(key), np.uint64) << bits
    key.sort()
    centre = (key >> (np.uint64(64) - bits)).astype(np.int32)
    count = np.bincount(centre, minlength=n)
    rank = np.arange(len(centre)) - np.repeat(np.cumsum(count) - count, count)
    fine = rank < members
    key, centre, rank = key[fine], centre[fine], rank[fine]
    who, is_new = np.full((n, members), -1, np.int32), np.zeros((n, members), bool)
    who[centre, rank], is_new[centre, rank] = key & ((np.uint64(1) << bits) - np.uint64(1)), key >> (np.uint64(63) - bits) & np.uint64(1) == 0
    del key, centre, rank, fine
    lists.new[:] = False
    far, held, size = lists.d.max(1), [], 0
    for a in range(0, n, step := max(1, GATHERED // (8 * members * max(members, v.shape[1])))):
        w, f = who[a : a + step], is_new[a : a + step]
        some = f.any(1)
        w, f = w[some], f[some]
        if len(w):
            d = within(v[np.where(w < 0, w[:, :1], w)])
            near = (d < far[w][:, :, None]) & (f[:, :, None] | f[:, None, :]) & (w[:, :, None] != w[:, None, :]) & ((w >= 0)[:, :, None] & (w >= 0)[:, None, :])
            g, i, j = np.nonzero(near)
            held.append((w[g, i], w[g, j], d[g, i, j]))
            size += len(g)
        if held and (size > HELD or a + step >= n):
            lists.offer(*(np.concatenate(x) for x in zip(*held, strict=True)))
            far, held, size = lists.d.max(1), [], 0
    return int(lists.new.sum())


class Marks:
    """Which (query, node) were seen: places of one array that is used again for the next
    queries, whose marks are larger, so that nothing is cleared."""

    def __init__(self, places: int):
        self.of, self.next = np.zeros(places, np.int32), 1

    def begin(self) -> None:
        if self.next > 2**30:
            self.of[:], self.next = 0, 1
        self.base = self.next

    def fresh(self, where: np.ndarray) -> np.ndarray:
        """The places not seen since ``begin``, once each; they are now."""
        where = where[self.of[where] < self.base]
        mine = np.arange(self.next, self.next + len(where), dtype=np.int32)
        self.next += len(where)
        self.of[where] = mine  # of equal ones the last stays
        return where[self.of[where] == mine]


def search(v: np.ndarray, links: np.ndarray, q: np.ndarray, beam: int, look: int, rounds: int, sample: int, marks: Marks, seed: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """The ``beam`` best nodes found for each row of q (-1: none), and their squared distances.

    links: the neighbours of each node, -1: none; marks: a place for each row and node."""
    n, beam = len(v), min(beam, len(v))
    start = np.sort(np.random.default_rng(seed).permutation(n)[:sample])
    middle = v[start].mean(0)
    x, y = (v[start] - middle), (q - middle)
    d = (x * x).sum(1)[None] - 2 * (y @ x.T)
    first = min(beam, len(start))
    got = start[np.argpartition(d, first - 1, axis=1)[:, :first]]
    ids, dist = np.full((len(q), beam), -1, np.int64), np.full((len(q), beam), np.inf, v.dtype)
    ids[:, :first] = got
    dist[:, :first] = ((v[got] - q[:, None]) ** 2).sum(2)
    looked = np.zeros(ids.shape, bool)
    marks.begin()
    marks.fresh((np.arange(len(q))[:, None] * n + got).ravel())
    for _ in range(rounds):
        open_ = np.where(looked | (ids < 0), np.inf, dist)
        go = np.argsort(open_, axis=1)[:, :look] if look < beam else np.argsort(open_, axis=1)
        row, col = np.nonzero(np.take_along_axis(open_, go, 1) < np.inf)
        if not len(row):
            break
        col = go[row, col]
        looked[row, col] = True
        near = links[ids[row, col]]
        where = marks.fresh((row[:, None] * n + near)[near >= 0])
        row, node = np.divmod(where, n)
        diff = v[node] - q[row]
        d = np.einsum("nd,nd->n", diff, diff)
        worst = dist.max(1)
        fine = d < worst[row]
        row, node, d = row[fine], node[fine], d[fine]
        if not len(row):
            continue
        order = np.lexsort((d, row))
        row, node, d = row[order], node[order], d[order]
        count = np.bincount(row, minlength=len(q))
        rank = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        fine = rank < beam
        wide = int(rank[fine].max()) + 1
        more, far = np.full((len(q), wide), -1, np.int64), np.full((len(q), wide), np.inf, v.dtype)
        more[row[fine], rank[fine]], far[row[fine], rank[fine]] = node[fine], d[fine]
        ids, dist, looked = np.concatenate([ids, more], 1), np.concatenate([dist, far], 1), np.concatenate([looked, np.zeros(more.shape, bool)], 1)
        best = np.argpartition(dist, beam - 1, axis=1)[:, :beam]
        ids, dist, looked = (np.take_along_axis(x, best, 1) for x in (ids, dist, looked))
    return ids, dist
