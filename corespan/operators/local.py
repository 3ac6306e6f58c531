"""The same methods on a graph that one task holds, as compressed adjacency arrays.

For components of a checked size: many small ones are solved side by side, one task each.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

UNSEEN = np.iinfo(np.int32).max
ALL = np.uint64(2**64 - 1)


@dataclass
class Counts:
    full_bfs: int = 0
    ball_calls: int = 0
    supersteps: int = 0
    causes: dict[str, int] = field(default_factory=dict)

    @property
    def traversals(self) -> int:
        return self.full_bfs + self.ball_calls


class OutOfTime(Exception):
    """A run went on beyond the time that it was given."""


class LocalGraph:
    """ids: vertex ids in order; half-edges must be symmetric, without loops and repeats.
    until: when searches end with ``OutOfTime`` (never, unless set), by ``time.perf_counter``."""

    until = float("inf")

    def __init__(self, src: np.ndarray, dst: np.ndarray, isolated: np.ndarray | None = None):
        self.ids = np.unique(src if isolated is None else np.concatenate([src, isolated]))
        self.n = len(self.ids)
        # sorted as one number each, in place: a task's memory goes by its half-edges
        s = np.searchsorted(self.ids, src)
        pair = s * max(self.n, 1)
        pair += np.searchsorted(self.ids, dst)
        pair.sort()
        self.to = pair
        self.to %= max(self.n, 1)
        self.deg = np.bincount(s, minlength=self.n)
        self.at = np.concatenate([[0], np.cumsum(self.deg)])
        self.some = np.flatnonzero(self.deg)

    def packed(self) -> bytes:
        """The graph as bytes, four a half-edge; ``unpacked`` gives it back without sorting."""
        return b"".join([np.array([self.n, len(self.to)]).tobytes(), self.ids.astype(np.int64).tobytes(), self.deg.astype(np.int32).tobytes(), self.to.astype(np.int32).tobytes()])

    @staticmethod
    def unpacked(data: bytes) -> "LocalGraph":
        g = object.__new__(LocalGraph)
        g.n, many = (int(x) for x in np.frombuffer(data, np.int64, 2))
        g.ids = np.frombuffer(data, np.int64, g.n, 16)
        g.deg = np.frombuffer(data, np.int32, g.n, 16 + 8 * g.n).astype(np.int64)
        g.to = np.frombuffer(data, np.int32, many, 16 + 12 * g.n).astype(np.int64)
        g.at = np.concatenate([[0], np.cumsum(g.deg)])
        g.some = np.flatnonzero(g.deg)
        return g

    @cached_property
    def slots(self) -> list[np.ndarray] | None:
        """First, second, ... neighbour of every vertex, ``n`` where it has fewer; none where a
        hub would make that much larger than the half-edges."""
        most = int(self.deg.max(initial=0))
        if not most or most > 16 or most * self.n > 4 * len(self.to):
            return None
        out = np.full((most, self.n), self.n, dtype=np.int64)
        row = np.repeat(np.arange(self.n), self.deg)
        out[np.arange(len(row)) - self.at[row], row] = self.to
        return list(out)

    @cached_property
    def place(self) -> np.ndarray:
        """Scratch of ``once``, a number a vertex (and one for none)."""
        return np.zeros(self.n + 1, dtype=np.int64)

    def once(self, near: np.ndarray) -> np.ndarray:
        """Each vertex once, in no order, without sorting."""
        return near[self.firsts(near)]

    def firsts(self, near: np.ndarray) -> np.ndarray:
        """Which rows those are."""
        count = np.arange(len(near))
        self.place[near] = count
        return self.place.take(near) == count

    def around(self, front: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Neighbours of the front, and the row of the front that each belongs to."""
        count = self.deg[front]
        row = np.repeat(np.arange(len(front)), count)
        return self.to[np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count) + self.at[front][row]], row

    def distances(self, roots: np.ndarray | list[int], most: int = UNSEEN) -> np.ndarray:
        self.in_time()
        dist = np.full(self.n + 1, UNSEEN, dtype=np.int32)
        dist[self.n] = -1  # no vertex
        front = np.unique(np.asarray(roots, dtype=np.int64))
        dist[front] = level = 0
        while len(front) and level < most:
            level += 1
            near = self.around(front)[0] if self.slots is None else np.concatenate([c.take(front) for c in self.slots])
            near = near[dist.take(near) == UNSEEN]
            dist[near] = level
            front = self.once(near)
        return dist[: self.n]

    def in_time(self) -> None:
        if time.perf_counter() > self.until:
            raise OutOfTime

    def ecc(self, root: int) -> int:
        d = self.distances([root])
        return int(d[d != UNSEEN].max())

    def levels(self, roots: list[int] | np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """Searches from up to 64 roots at once: level, vertices and the bits of the roots that
        are that far away.  A level looks at the neighbours of the last one only, unless they are
        a large part of the graph."""
        self.in_time()
        roots, slots = np.asarray(roots), self.slots
        fresh = np.zeros(self.n + 1, dtype=np.uint64)
        np.bitwise_or.at(fresh, roots, np.uint64(1) << np.arange(len(roots), dtype=np.uint64))
        unseen = ~fresh
        unseen[self.n] = 0  # no vertex
        front, level = np.unique(roots), 0
        bits = fresh[front]
        fresh[front] = 0
        while len(front):
            yield level, front, bits
            level += 1
            if 4 * int(self.deg.take(front).sum()) > len(self.to):
                fresh[front] = bits
                got = np.bitwise_or.reduceat(fresh[self.to], self.at[self.some]) & unseen[self.some]
                fresh[front] = 0
                new = got.nonzero()[0]
                front, bits = self.some[new], got[new]
            else:
                reached = []
                for near, new in ((c.take(front), bits) for c in slots) if slots else (self.near_bits(front, bits),):
                    new = new & unseen.take(near)
                    some = new.nonzero()[0]
                    near, new = near.take(some), new.take(some)
                    if self.firsts(near).all():
                        fresh[near] |= new
                    else:
                        np.bitwise_or.at(fresh, near, new)
                    reached.append(near)
                front = self.once(np.concatenate(reached))
                bits = fresh.take(front)
                fresh[front] = 0
            unseen[front] &= ~bits

    def near_bits(self, front: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        near, row = self.around(front)
        return near, bits[row]

    def many_ecc(self, roots: list[int] | np.ndarray) -> tuple[np.ndarray, int]:
        """Eccentricities of up to 64 roots at once, as bits, and the number of levels."""
        ecc, bit, level = np.zeros(len(roots), dtype=np.int64), np.arange(len(roots), dtype=np.uint64), 0
        for level, _, bits in self.levels(roots):
            ecc[(np.bitwise_or.reduce(bits) >> bit & np.uint64(1)) == 1] = level
        return ecc, level + 1

    def near_together(self, roots: np.ndarray) -> np.ndarray:
        """The roots in an order in which 64 in a row mostly lie close to each other: their
        searches then pass a vertex within a few levels, which keeps each level's work small."""
        open_, out = np.zeros(self.n + 1, dtype=bool), []
        open_[roots] = True
        for label in np.unique(self.component_labels()[roots]):
            far = self.distances([label])
            far = self.distances([int(np.where(far == UNSEEN, -1, far).argmax())])
            mine = roots[far[roots] != UNSEEN]
            for v in mine[np.argsort(far[mine], kind="stable")]:
                if not open_[v]:
                    continue
                patch = front = np.array([v])
                open_[v] = False
                while len(front) and len(patch) < 64:
                    near = self.around(front)[0]
                    front = np.unique(near[open_[near]])[: 64 - len(patch)]
                    open_[front] = False
                    patch = np.concatenate([patch, front])
                out.append(patch)
        return np.concatenate(out) if out else roots

    def all_ecc(self, roots: np.ndarray | None = None, bounded: bool = False, ordered: bool = False) -> np.ndarray:
        """Eccentricities of the roots (none: of all vertices), 64 at a time.  bounded: first
        those that few searches settle.  ordered: roots that lie together are so already."""
        roots = np.arange(self.n) if roots is None else np.asarray(roots)
        out = self.bounded_ecc(roots) if bounded else np.full(len(roots), -1, dtype=np.int64)
        rest = roots[out < 0]
        found = np.zeros(self.n, dtype=np.int64)
        # few levels: each is most of the graph, whatever the order
        rest = self.near_together(rest) if len(rest) > 64 and self.slots is not None and not ordered else rest
        for lo in range(0, len(rest), 64):
            found[rest[lo : lo + 64]] = self.many_ecc(rest[lo : lo + 64])[0]
        return np.where(out < 0, found[roots], out)

    def bounded_ecc(self, roots: np.ndarray) -> np.ndarray:
        """Eccentricities of the roots whose lower and upper bounds meet after searches from
        others, -1 of the rest.  Searches start by turns from the smallest lower bound, ties in a
        mixed order, and from the vertex farthest from there that was not searched, and end when
        they settle fewer roots than searches of 64 at once would in that time (these take every
        half-edge a level).

        Lower bounds hold the distances to all that were searched; so the upper bound by way of a
        vertex only has to reach the farthest of the others from it, not its eccentricity."""
        low, up = np.zeros(self.n, dtype=np.int64), np.where(self.deg > 0, UNSEEN, 0).astype(np.int64)
        mixed, searched = np.random.default_rng(42).permutation(self.n), np.zeros(self.n, dtype=bool)
        open_, far, gains = roots[up[roots] > 0], None, []
        while len(open_):
            least = open_[low[open_] == low[open_].min()]
            v = int(least[mixed[least].argmin()]) if far is None else far
            d = self.distances([v]).astype(np.int64)
            seen = d != UNSEEN
            d[~seen] = 0
            e = int(d.max())
            np.maximum(low, np.maximum(e - d, d), out=low, where=seen)
            searched[v] = True
            others = np.where(searched, 0, d)
            np.minimum(up, np.maximum(low, d + int(others.max())), out=up, where=seen)
            low[v] = up[v] = e
            if far is None and (most := int(others.max())):
                rest = np.flatnonzero(others == most)
                far = int(rest[mixed[rest].argmin()])
            else:
                far = None
            left = open_[low[open_] < up[open_]]
            gains = [*gains[-15:], len(open_) - len(left)]
            open_ = left
            if len(gains) == 16 and sum(gains) * e < 16 * 64 * 13:
                break
        return np.where(low[roots] == up[roots], low[roots], -1)

    def center(self, rule: str = "max_degree") -> int:
        some = self.some if len(self.some) else np.arange(self.n)
        return int(some[0]) if rule == "first_id" else int(some[self.deg[some].argmax()])

    def component_labels(self) -> np.ndarray:
        """The first vertex of each vertex's component, by least labels and jumping."""
        label, first = np.arange(self.n), self.at[self.some]
        while len(self.some):
            low = label.copy()
            near = np.minimum.reduceat(label[self.to], first)
            np.minimum.at(low, label[self.some], near)  # hook each root to the least near it
            low[self.some] = np.minimum(low[self.some], near)
            while (low != (low := low[low])).any():
                pass
            if (low == label).all():
                break
            label = low
        return label

    def components(self) -> list["LocalGraph"]:
        """Each component with edges as a graph of its own, the largest first."""
        label = self.component_labels()
        order = np.argsort(label, kind="stable")
        place = np.empty(self.n, dtype=np.int64)
        place[order] = np.arange(self.n)
        deg = self.deg[order]
        to = place[self.around(order)[0]]
        at = np.concatenate([[0], np.cumsum(deg)])
        edge = np.flatnonzero(np.r_[True, np.diff(label[order]) != 0, True]) if self.n else np.zeros(1, int)
        out = []
        for a, b in zip(edge[:-1], edge[1:], strict=True):
            if b - a > 1:
                part = object.__new__(LocalGraph)
                part.until = self.until
                part.ids, part.n, part.deg, part.at, part.to, part.some = self.ids[order[a:b]], int(b - a), deg[a:b], at[a : b + 1] - at[a], to[at[a] : at[b]] - a, np.arange(b - a)
                out.append(part)
        return sorted(out, key=lambda x: -x.n)

    def spread(self, ub: np.ndarray, seeds: np.ndarray, bound: int) -> np.ndarray:
        """Upper bounds spread outward from the seeds, in place, within the bound."""
        front = seeds[ub[seeds] < bound]
        while len(front):
            near, row = self.around(front)
            offer = ub[front][row] + 1
            better = offer < ub[near]
            near, offer = near[better], offer[better]
            np.minimum.at(ub, near, offer)
            front = np.unique(near)
            front = front[ub[front] < bound]
        return ub

    def chains(self) -> list[tuple[int, int, int, bool]]:
        """(tip, end, hops, end is a tip)."""
        out = []
        for tip in np.flatnonzero(self.deg == 1):
            before, now, hops = int(tip), int(self.to[self.at[tip]]), 1
            while self.deg[now] == 2:
                a, b = self.to[self.at[now] : self.at[now] + 2]
                before, now, hops = now, int(b if a == before else a), hops + 1
            out.append((int(tip), now, hops, bool(self.deg[now] == 1)))
        return out

    def chain_pruned(self) -> tuple[np.ndarray, np.ndarray]:
        """Which vertices a chain's tip stands for, and which tips are kept."""
        gone, kept = np.zeros(self.n, dtype=bool), np.zeros(self.n, dtype=bool)
        chains = self.chains()
        best: dict[int, tuple[int, int]] = {}
        for tip, end, hops, lone in chains:
            if lone:
                (kept if tip < end else gone)[tip] = True
            else:
                best[end] = max(best.get(end, (0, 0)), (hops, -tip))
        if not best:
            return gone, kept
        res = np.full(self.n, -1, dtype=np.int64)
        ends = np.array(list(best))
        res[ends] = [best[e][0] for e in best]
        own, inbound, front = res.copy(), np.full(self.n, -1, dtype=np.int64), ends
        while len(front):
            front = front[res[front] > 0]
            near, row = self.around(front)
            offer = res[front][row] - 1
            np.maximum.at(inbound, near, offer)
            better = offer > res[near]
            near, offer = near[better], offer[better]
            np.maximum.at(res, near, offer)
            front = np.unique(near)
        winners = {-t for e, (h, t) in best.items() if inbound[e] < own[e]}
        gone |= res >= 0
        for tip, _, _, lone in chains:
            if not lone:
                gone[tip] = tip not in winners
                kept[tip] = tip in winners
        gone &= ~kept
        return gone, kept


@dataclass
class Options:
    center: str = "max_degree"
    core_ball: bool = True
    chains: bool = True
    bound_ball: bool = True
    order: str = "random"
    seed: int = 42
    batch: int = 64


def order_of(active: np.ndarray, g: LocalGraph, ub: np.ndarray, o: Options) -> np.ndarray:
    if o.order == "id":
        return active
    if o.order == "ub":
        return active[np.lexsort((active, g.deg[active], -ub[active]))]
    if o.order == "low_degree":
        return active[np.lexsort((active, g.deg[active]))]
    x = g.ids[active].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(o.seed * 2 + 1)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    return active[np.argsort(x ^ (x >> np.uint64(32)), kind="stable")]


#: Vertices outside the core ball beyond which another centre is looked for, searches for it.
RECENTRE, CENTRES = 4096, 8


def recentred(g: LocalGraph, u: int, dist: np.ndarray, w: int, far: np.ndarray, reached: np.ndarray, bound: int, c: Counts) -> tuple[np.ndarray, dict[int, int]]:
    """Distances from the vertex that leaves the fewest outside its core ball, of those looked
    at: the centre u, and by turns the vertex of the smallest lower bound so far and one farthest
    from it.  Any vertex can be the ball's centre.  Also gives the eccentricities found."""
    low, more, best, d = np.where(reached, 0, UNSEEN), {}, dist, far

    def add(v: int, d: np.ndarray) -> None:
        e = int(d[reached].max())
        low[reached] = np.maximum(low[reached], np.maximum(d[reached], e - d[reached]))
        low[v] = UNSEEN  # not twice

    add(u, dist)
    add(w, far)
    for turn in range(CENTRES):
        if turn % 2 == 0 and low.min() == UNSEEN:
            break
        v = int(low.argmin()) if turn % 2 == 0 else int(np.where(reached, d, -1).argmax())
        if v in more or v in (u, w):
            continue
        d = g.distances([v])
        more[v] = int(d[reached].max())
        c.full_bfs, c.supersteps = c.full_bfs + 1, c.supersteps + more[v]
        add(v, d)
        bound = max(bound, more[v])
        if int((d[reached] > bound // 2).sum()) < int((best[reached] > bound // 2).sum()):
            best = d
    return best, more


def core_first(g: LocalGraph, o: Options | None = None) -> tuple[int, tuple[int, int], Counts]:
    """Largest eccentricity of any component, the ends of a path of that length, counts.

    A double sweep bounds it from below; the core ball, chains and bound balls leave few
    vertices; those are searched in batches until none can beat the bound."""
    o, c = o or Options(), Counts()
    if not g.n:
        return 0, (-1, -1), c
    if not len(g.some):
        c.causes = {"degree_0": g.n}
        return 0, (int(g.ids[0]), int(g.ids[0])), c
    u = g.center(o.center)
    dist = g.distances([u])
    reached = dist != UNSEEN
    w = int(np.flatnonzero(dist == dist[reached].max())[0])
    ub = np.full(g.n, UNSEEN, dtype=np.int64)
    ecc = np.full(g.n, -1, dtype=np.int64)
    ecc[g.deg == 0] = 0
    far = g.distances([w])
    ecc[u], ecc[w] = dist[reached].max(), far[reached].max()
    c.full_bfs = 1 if u == w else 2
    c.supersteps = int(ecc[u] + ecc[w])
    bound, end = int(max(ecc[u], ecc[w])), (w if ecc[w] >= ecc[u] else u)
    if o.core_ball and int((dist[reached] > bound // 2).sum()) > RECENTRE:
        dist, more = recentred(g, u, dist, w, far, reached, bound, c)
        for v, e in more.items():
            ecc[v] = e
            if e > bound:
                bound, end = e, v
    found = np.flatnonzero((ecc >= 0) & (g.deg > 0))
    gone, kept = g.chain_pruned() if o.chains else (np.zeros(g.n, bool), np.zeros(g.n, bool))
    c.ball_calls += o.core_ball
    batch = min(4, o.batch)

    def in_ball() -> np.ndarray:
        return reached & (dist <= bound // 2) & ~kept if o.core_ball else np.zeros(g.n, bool)

    def learn(found: np.ndarray, old: int) -> None:
        """Bounds from the evaluated, and from all that stood at the old bound."""
        known = np.where(ecc >= 0, np.minimum(ecc, ub), ub)
        seeds = found[ecc[found] < bound]
        if bound > old:
            seeds = np.union1d(seeds, np.flatnonzero((known == old) & (g.deg > 0)))
        g.spread(known, seeds, bound)
        np.minimum(ub, known, out=ub)

    if o.bound_ball:
        learn(found, bound)
    if int(reached.sum()) == g.n and (g.deg == 2).all():  # a cycle: all are as eccentric
        np.minimum(ub, bound, out=ub)
    while True:
        active = np.flatnonzero((ecc < 0) & ~gone & ~in_ball() & (ub > bound))
        if not len(active):
            break
        roots = order_of(active, g, ub, o)[:batch].tolist()
        got, steps = g.many_ecc(roots) if len(roots) > 1 else (np.array([g.ecc(roots[0])]), 0)
        ecc[roots] = got
        c.full_bfs += len(roots)
        c.supersteps += steps or int(got[0]) + 1
        old, best = bound, int(got.max())
        if best > bound:
            bound, end = best, int(roots[int(got.argmax())])
            c.ball_calls += o.core_ball and bound // 2 > old // 2
        open_ = len(active) - len(roots)
        if o.bound_ball:
            learn(np.array(roots), old)
            open_ = int(((ecc < 0) & ~gone & ~in_ball() & (ub > bound)).sum())
        # while balls take out more than is searched, and at that rate few searches are left, small
        # batches waste fewer searches
        went = len(active) - len(roots) - open_
        if went <= 4 * len(roots) or open_ * len(roots) > 4 * batch * went:
            batch = min(o.batch, batch * 2)
    searched = (ecc >= 0) & (g.deg > 0)
    c.causes = {"degree_0": int((g.deg == 0).sum()), "evaluated": int(searched.sum())}
    left = ~searched & (g.deg > 0)
    for name, mask in (("core_ball", in_ball()), ("chain", gone), ("bound_ball", ub <= bound)):
        c.causes[name] = int((left & mask).sum())
        left &= ~mask
    far = g.distances([end])
    other = int(np.flatnonzero(far == far[far != UNSEEN].max())[0])
    return bound, (int(g.ids[end]), int(g.ids[other])), c


def core_first_parts(g: LocalGraph, o: Options | None = None) -> tuple[int, tuple[int, int], Counts, int, int]:
    """The same, component by component, the largest first: one too small to hold a longer
    path ends it, and on a tree the double sweep is exact.  Also gives the number of
    components and the diameter of the one with most vertices."""
    best, ends, largest, c = -1, (-1, -1), 0, Counts(causes={})
    parts, lone = g.components(), int((g.deg == 0).sum())
    if lone:
        c.causes["degree_0"] = lone
        best, ends = 0, (int(g.ids[np.flatnonzero(g.deg == 0)[0]]),) * 2
    for i, part in enumerate(parts):
        if part.n - 1 <= best:
            c.causes["component"] = c.causes.get("component", 0) + sum(p.n for p in parts[i:])
            break
        if len(part.to) == 2 * (part.n - 1):
            d = part.distances([part.center()])
            a = int(d.argmax())
            far = part.distances([a])
            value, pair = int(far.max()), (int(part.ids[a]), int(part.ids[int(far.argmax())]))
            c.full_bfs += 2
            c.supersteps += value + int(d.max())
            c.causes["evaluated"] = c.causes.get("evaluated", 0) + min(2, part.n)
            c.causes["tree"] = c.causes.get("tree", 0) + max(0, part.n - 2)
        else:
            value, pair, one = core_first(part, o)
            c.full_bfs, c.ball_calls, c.supersteps = c.full_bfs + one.full_bfs, c.ball_calls + one.ball_calls, c.supersteps + one.supersteps
            for k, v in one.causes.items():
                c.causes[k] = c.causes.get(k, 0) + v
        if value > best:
            best, ends = value, pair
        largest = value if i == 0 else max(largest, value) if part.n == parts[0].n else largest
    return max(best, 0), ends, c, len(parts) + lone, largest


def method_parts(g: LocalGraph, method: str) -> tuple[int, tuple[int, int], Counts, int, int]:
    """A baseline, component by component; the same figures, but no ends."""
    best, largest, c = 0, 0, Counts()
    parts = g.components()
    for part in parts:
        value, one = METHODS[method](part)
        c.full_bfs, c.supersteps, best = c.full_bfs + one.full_bfs, c.supersteps + one.supersteps, max(best, value)
        largest = max(largest, value) if part.n == parts[0].n else largest
    return best, (-1, -1), c, len(parts) + int((g.deg == 0).sum()), largest


def bound_balls_only(g: LocalGraph) -> tuple[int, Counts]:
    """The method without a centre of its own: a sweep from the first vertex, then bound balls
    alone.  What the core and the chains add is what it lacks."""
    value, _, c = core_first(g, Options(center="first_id", core_ball=False, chains=False))
    return value, c


def all_pairs(g: LocalGraph) -> tuple[int, Counts]:
    return int(g.all_ecc().max(initial=0)), Counts(full_bfs=g.n)


def fringe_descent(g: LocalGraph, center: str = "max_degree") -> tuple[int, Counts]:
    """Levels of one search, from the farthest inward: once the best found exceeds twice the
    next level, two vertices of the levels left cannot be farther apart.  One component."""
    c = Counts()
    if not len(g.some):
        return 0, c
    dist = g.distances([g.center(center)])
    level = int(dist[dist != UNSEEN].max())
    best, c.full_bfs, c.supersteps = level, 1, level
    while level > 0:
        fringe = np.flatnonzero(dist == level)
        for lo in range(0, len(fringe), 64):
            got, steps = g.many_ecc(fringe[lo : lo + 64].tolist())
            c.full_bfs += len(got)
            c.supersteps += steps
            best = max(best, int(got.max()))
        if best > 2 * (level - 1):
            break
        level -= 1
    return best, c


def upper_bound_sweep(g: LocalGraph) -> tuple[int, Counts]:
    """Double sweep, then vertices in the order of their upper bounds; each search lowers the
    bounds of the whole component."""
    c = Counts()
    if not len(g.some):
        return 0, c
    ub = np.where(g.deg > 0, UNSEEN, 0).astype(np.int64)

    def search(v: int) -> tuple[int, np.ndarray]:
        d = g.distances([v])
        e = int(d[d != UNSEEN].max())
        c.full_bfs += 1
        c.supersteps += e
        np.minimum(ub, np.where(d == UNSEEN, UNSEEN, d.astype(np.int64) + e), out=ub)
        ub[v] = -1
        return e, d

    best, d = search(g.center())
    best = max(best, search(int(np.flatnonzero(d == d[d != UNSEEN].max())[0]))[0])
    while ub.max() > best:
        best = max(best, search(int(ub.argmax()))[0])
    return best, c


def interval_bounds(g: LocalGraph) -> tuple[int, Counts]:
    """Lower and upper bounds of every eccentricity; the next to search is by turns the one of
    the largest upper and of the smallest lower bound, until no upper bound beats the best."""
    c = Counts()
    if not len(g.some):
        return 0, c
    low, up = np.zeros(g.n, dtype=np.int64), np.where(g.deg > 0, UNSEEN, 0).astype(np.int64)
    open_, best, turn = g.deg > 0, 0, True
    while True:
        open_ &= (up > best) & (low != up)
        some = np.flatnonzero(open_)
        if not len(some):
            return best, c
        v = int(some[np.lexsort((-g.deg[some], -up[some]))[0]] if turn else some[np.lexsort((-g.deg[some], low[some]))[0]])
        turn = not turn
        d = g.distances([v]).astype(np.int64)
        seen = d != UNSEEN
        e = int(d[seen].max())
        c.full_bfs += 1
        c.supersteps += e
        best = max(best, e)
        low[seen] = np.maximum(low[seen], np.maximum(e - d[seen], d[seen]))
        up[seen] = np.minimum(up[seen], e + d[seen])
        low[v] = up[v] = e
        best = max(best, int(low.max()))


METHODS = {f.__name__: f for f in (all_pairs, fringe_descent, upper_bound_sweep, interval_bounds, bound_balls_only)}
