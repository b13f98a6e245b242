"""Array kernels: bounded shortest paths and counts within reach, for one edge and all its positions at once."""

from __future__ import annotations

import copy
import heapq
import math
from collections import OrderedDict
from collections.abc import Iterator
from dataclasses import dataclass, field
from typing import NamedTuple

import numpy as np

FAR = np.int64(1) << 60
CACHED = 1 << 22  # distances that a worker remembers
TABLE = 1 << 22  # distances that a worker finds together
ROWS = 1 << 15  # of those below, at a time where each takes several steps
CHUNK = 1 << 19  # pairs of an edge and a position that a worker looks at together


def concat_ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Indices of several ranges, one after another."""
    total = int(counts.sum())
    return np.repeat(starts - (np.cumsum(counts) - counts), counts) + np.arange(total)


class Remembered(OrderedDict):
    """Searches of a worker by source; ``held``: the distances in them."""

    held = 0


@dataclass
class Graph:
    """A network and its positions as arrays. Locations and edges are numbered 0, 1, ...; edge_ids and loc_ids give their names."""

    loc_ids: np.ndarray
    edge_ids: np.ndarray
    p: np.ndarray
    q: np.ndarray
    w: np.ndarray
    pos_edge: np.ndarray  # sorted by edge, then offset
    pos_off: np.ndarray
    pos_mult: np.ndarray
    cache: Remembered = field(default_factory=lambda: Remembered())

    def __post_init__(self):
        n, m = len(self.loc_ids), len(self.edge_ids)
        ends = np.concatenate([self.p, self.q])
        order = np.argsort(ends, kind="stable")
        self.adj_edge = np.concatenate([np.arange(m)] * 2)[order] if m else np.zeros(0, np.int64)
        self.adj_start = np.searchsorted(ends[order], np.arange(n + 1))
        self.neighbours: dict[int, list[tuple[int, int]]] = {}  # of the locations that a search came by
        self.zone = np.cumsum(self.w + 2) - (self.w + 2) + 1
        self.total_len = int(self.w.sum())
        self.count_positions()

    def count_positions(self) -> None:
        self.pos_start = np.searchsorted(self.pos_edge, np.arange(len(self.edge_ids) + 1))
        self.cum = np.concatenate([[0], np.cumsum(self.pos_mult)])
        self.n = self.cum[self.pos_start[1:]] - self.cum[self.pos_start[:-1]]
        self.total_n = int(self.pos_mult.sum())

    def __getstate__(self) -> dict:
        return {k: getattr(self, k) for k in ("loc_ids", "edge_ids", "p", "q", "w", "pos_edge", "pos_off", "pos_mult")}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state, cache=Remembered())
        self.__post_init__()

    @classmethod
    def build(cls, edges, positions, locations=()) -> Graph:
        """From rows (edge_id, p, q, w) and (edge_id, offset, mult) as arrays of columns, with any ids and in any order."""
        ids, p, q, w = (np.asarray(c, np.int64) for c in edges)
        locs = np.unique(np.concatenate([p, q, np.asarray(locations, np.int64)]))
        order = np.argsort(ids)
        ids = ids[order]
        e, off, mult = (np.asarray(c, np.int64) for c in positions)
        e = np.searchsorted(ids, e)
        by = np.lexsort((off, e))
        return cls(locs, ids, np.searchsorted(locs, p[order]), np.searchsorted(locs, q[order]), w[order], e[by], off[by], mult[by])

    def zones(self, f: np.ndarray | None = None) -> Zones:
        """The sorted offsets of some edges (or of all) laid end to end; memory goes with the positions, not with lengths."""
        if f is None:
            if not hasattr(self, "_zones"):
                self._zones = Zones(self.zone, self.zone[self.pos_edge] + self.pos_off, self.cum, self.cum[self.pos_start[:-1]])
            return self._zones
        counts = self.pos_start[f + 1] - self.pos_start[f]
        at = concat_ranges(self.pos_start[f], counts)
        width = self.w[f] + 2
        start = np.cumsum(width) - width + 1
        cum = np.concatenate([[0], np.cumsum(self.pos_mult[at])])
        return Zones(start, np.repeat(start, counts) + self.pos_off[at], cum, cum[np.cumsum(counts) - counts])

    def search(self, source: int, limit: int) -> tuple[np.ndarray, np.ndarray]:
        """Locations within ``limit`` of a location and their distances; remembered for neighbouring edges."""
        known = self.cache.get(source)
        if known is not None and known[0] >= limit:
            locs, dist = known[1], known[2]
            keep = dist <= limit
            return locs[keep], dist[keep]
        done: dict[int, int] = {}
        heap = [(0, source)]
        best = {source: 0}
        neighbours = self.neighbours
        other, weight = self.csr()
        while heap:
            d, u = heapq.heappop(heap)
            if u in done:
                continue
            done[u] = d
            near = neighbours.get(u)
            if near is None:
                a, b = self.adj_start[u], self.adj_start[u + 1]
                near = neighbours[u] = list(zip(other[a:b].tolist(), weight[a:b].tolist(), strict=True))
            for v, w in near:
                nd = d + w
                if nd <= limit and nd < best.get(v, FAR):
                    best[v] = nd
                    heapq.heappush(heap, (nd, v))
        locs, dist = np.fromiter(done, np.int64, len(done)), np.fromiter(done.values(), np.int64, len(done))
        self.keep(source, limit, locs, dist)
        return locs, dist

    def csr(self) -> tuple[np.ndarray, np.ndarray]:
        """What lies across each incident edge, and its length, in the order of ``adj_edge``."""
        if not hasattr(self, "_csr"):
            at = np.repeat(np.arange(len(self.loc_ids)), np.diff(self.adj_start))
            self._csr = self.p[self.adj_edge] + self.q[self.adj_edge] - at, self.w[self.adj_edge]
        return self._csr

    def table(self, rows: int) -> np.ndarray:
        """Scratch of ``rows`` times all locations, FAR wherever nothing is being looked at."""
        if len(getattr(self, "_table", ())) < rows * len(self.loc_ids):
            self._table = np.full(rows * len(self.loc_ids), FAR)
        return self._table

    def search_many(self, sources: np.ndarray, limit: int) -> np.ndarray:
        """The searches of several locations together: sorted keys (place in ``sources`` times the locations, plus location) of what is
        within ``limit``. Their distances stay in :meth:`table` until the caller sets them back to FAR."""
        n, dist = len(self.loc_ids), self.table(len(sources))
        other, weight = self.csr()
        keys = np.arange(len(sources)) * n + sources
        dist[keys] = 0
        seen = [keys]
        while len(keys):
            loc = keys % n
            counts = self.adj_start[loc + 1] - self.adj_start[loc]
            at = concat_ranges(self.adj_start[loc], counts)
            to, d = np.repeat(keys - loc, counts) + other[at], np.repeat(dist[keys], counts) + weight[at]
            better = (d <= limit) & (d < dist[to])
            to, d = to[better], d[better]
            np.minimum.at(dist, to, d)
            keys = np.unique(to)
            seen.append(keys)
        return np.unique(np.concatenate(seen))

    def search_from(self, sources: np.ndarray, limit: int) -> np.ndarray:
        """Locations within ``limit`` of the nearest of several."""
        keys, dist = np.unique(sources), self.table(1)
        other, weight = self.csr()
        dist[keys] = 0
        seen = [keys]
        while len(keys):
            counts = self.adj_start[keys + 1] - self.adj_start[keys]
            at = concat_ranges(self.adj_start[keys], counts)
            to, d = other[at], np.repeat(dist[keys], counts) + weight[at]
            better = (d <= limit) & (d < dist[to])
            to, d = to[better], d[better]
            np.minimum.at(dist, to, d)
            keys = np.unique(to)
            seen.append(keys)
        found = np.unique(np.concatenate(seen))
        dist[found] = FAR
        return found

    def remember(self, sources: np.ndarray, limit: int) -> None:
        """Searches several locations together, for :meth:`search` to find; some at a time, as :data:`TABLE` allows."""
        sources = np.array([s for s in np.unique(sources).tolist() if self.cache.get(s, (-1,))[0] < limit], np.int64)
        for at in range(0, len(sources), self.at_once()):
            some = sources[at : at + self.at_once()]
            keys = self.search_many(some, limit)
            d = self._table[keys]
            self._table[keys] = FAR
            cuts = np.searchsorted(keys, np.arange(len(some) + 1) * len(self.loc_ids))
            for s, a, b in zip(some.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                self.keep(s, limit, keys[a:b] % len(self.loc_ids), d[a:b])

    def at_once(self) -> int:
        return max(1, TABLE // max(1, len(self.loc_ids)))

    def keep(self, source: int, limit: int, locs: np.ndarray, dist: np.ndarray) -> None:
        known = self.cache.pop(source, None)
        if known is not None:
            self.cache.held -= len(known[1])
        self.cache[source] = (limit, locs, dist)
        self.cache.held += len(locs)
        while self.cache.held > CACHED and len(self.cache) > 2:  # by what they hold, not by their number
            self.cache.held -= len(self.cache.popitem(last=False)[1][1])

    def laid(self, edge_id, offset, mult) -> Graph:
        """The same network with other positions; what was found about the network is kept."""
        e, off, m = (np.asarray(c, np.int64) for c in (np.searchsorted(self.edge_ids, np.asarray(edge_id, np.int64)), offset, mult))
        by = np.lexsort((off, e))
        out = copy.copy(self)
        for made in ("_zones", "_pieces", "_far"):
            out.__dict__.pop(made, None)
        out.pos_edge, out.pos_off, out.pos_mult = e[by], off[by], m[by]
        out.count_positions()
        return out

    def positions_of(self, e: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.pos_start[e], self.pos_start[e + 1]
        return self.pos_off[a:b], self.pos_mult[a:b]

    def scratch(self) -> tuple[np.ndarray, np.ndarray]:
        if not hasattr(self, "_scratch"):
            self._scratch = np.full(len(self.loc_ids), FAR), np.full(len(self.loc_ids), FAR)
        return self._scratch

    def near_edges(self, e: int, limit: int) -> Pairs:
        """Edges with an end within ``limit`` of an end of e (e itself left out) and the four end distances."""
        dp, dq = self.scratch()
        lp, xp = self.search(int(self.p[e]), limit)
        lq, xq = self.search(int(self.q[e]), limit)
        dp[lp], dq[lq] = xp, xq
        locs = np.concatenate([lp, lq])
        f = np.unique(self.adj_edge[concat_ranges(self.adj_start[locs], self.adj_start[locs + 1] - self.adj_start[locs])])
        f = f[f != e]
        out = Pairs(f, self.w[f], self.n[f], dp[self.p[f]], dp[self.q[f]], dq[self.p[f]], dq[self.q[f]], int(dp[self.q[e]]))
        dp[lp], dq[lq] = FAR, FAR
        return out


class Zones(NamedTuple):
    """Edges laid end to end, each with room for the keys -1 to its length: where each starts, the sorted offsets of all, events
    up to each of them, and events before each edge."""

    start: np.ndarray
    keys: np.ndarray
    cum: np.ndarray
    before: np.ndarray

    def take(self, f: np.ndarray) -> Zones:
        return Zones(self.start[f], self.keys, self.cum, self.before[f])


@dataclass
class Pairs:
    f: np.ndarray
    w: np.ndarray
    n: np.ndarray
    dpp: np.ndarray
    dpq: np.ndarray
    dqp: np.ndarray
    dqq: np.ndarray
    across: int  # distance between the ends of e

    def take(self, keep: np.ndarray) -> Pairs:
        return Pairs(self.f[keep], self.w[keep], self.n[keep], self.dpp[keep], self.dpq[keep], self.dqp[keep], self.dqq[keep], self.across)

    @property
    def d_min(self) -> np.ndarray:
        return np.minimum(np.minimum(self.dpp, self.dpq), np.minimum(self.dqp, self.dqq))

    def end_distances(self, x: np.ndarray, w_e: int) -> tuple[np.ndarray, np.ndarray]:
        """Distances of positions x of e to both ends of every f: arrays (f, x)."""
        back = (w_e - x)[None, :]
        at_p = np.minimum(x[None, :] + self.dpp[:, None], back + self.dqp[:, None])
        return at_p, np.minimum(x[None, :] + self.dpq[:, None], back + self.dqq[:, None])


def own_edge(x: np.ndarray, mult: np.ndarray, w: int, across: int, t: int) -> tuple[np.ndarray, np.ndarray]:
    """N and L on the edge that carries the positions, detours round its ends included."""
    cum = np.concatenate([[0], np.cumsum(mult)])
    upto = lambda key: cum[np.searchsorted(x, key, side="right")]
    before = lambda key: cum[np.searchsorted(x, key, side="left")]
    to_p, to_q = np.minimum(x, w - x + across), np.minimum(w - x, x + across)
    rp, rq = t - to_p, t - to_q
    left = np.where(rp >= x - t, before(x), upto(np.where(rp >= 0, rp, -1)) + before(x) - before(x - t))
    right = np.where(rq >= w - x - t, cum[-1] - upto(x), cum[-1] - before(np.where(rq >= 0, w - rq, w + 1)) + upto(x + t) - upto(x))
    length = np.minimum(x, t + np.maximum(rp, 0)) + np.minimum(w - x, t + np.maximum(rq, 0))
    return left + mult + right, length


def count_from_ends(offs: np.ndarray, cum: np.ndarray, rp: np.ndarray, rq: np.ndarray, w: int) -> np.ndarray:
    """Events up to rp from the low end and up to rq from the high end; negative reach counts nothing, also on the end itself."""
    low = np.where(rp >= 0, cum[np.searchsorted(offs, rp, side="right")], 0)
    return low + np.where(rq >= 0, cum[-1] - cum[np.searchsorted(offs, w - rq, side="left")], 0)


def partial_search(g: Graph, pairs: Pairs, x: np.ndarray, w_e: int, t: int) -> tuple[np.ndarray, np.ndarray]:
    """Partly covered edges one by one: for every position two binary searches in the edge's sorted offsets."""
    n, length = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
    at_p, at_q = pairs.end_distances(x, w_e)
    for j, f in enumerate(pairs.f):
        a, b = g.pos_start[f], g.pos_start[f + 1]
        offs, cum = g.pos_off[a:b], g.cum[a : b + 1] - g.cum[a]
        rp, rq = t - at_p[j], t - at_q[j]
        reach = np.maximum(rp, 0) + np.maximum(rq, 0)
        whole = reach >= pairs.w[j]
        n += np.where(whole, pairs.n[j], count_from_ends(offs, cum, rp, rq, int(pairs.w[j])))
        length += np.where(whole, pairs.w[j], reach)
    return n, length


def partial_sweep(g: Graph, pairs: Pairs, x: np.ndarray, w_e: int, t: int, zones: Zones | None = None, counters: dict | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Partly covered edges all at once: for each, one pointer per end moves along its sorted offsets from position to position."""
    at_p, at_q = pairs.end_distances(x, w_e)
    rp, rq = t - at_p, t - at_q
    w = pairs.w[:, None]
    reach = np.maximum(rp, 0) + np.maximum(rq, 0)
    whole = reach >= w
    zones = zones or g.zones(pairs.f)
    # offsets up to the first key are reached from p; those above the second from q
    keys = np.stack([np.clip(rp, -1, w), np.clip(w - rq - 1, -1, w)])
    at, moves = sweep_pointers(x, zones.start[:, None] + keys, zones.keys)
    if counters is not None:
        counters["moves"] = counters.get("moves", 0) + moves
    low, high = zones.cum[at] - zones.before[:, None]
    n = np.where(whole, pairs.n[:, None], low + pairs.n[:, None] - high)
    return n.sum(axis=0), np.where(whole, w, reach).sum(axis=0)


def sweep_pointers(x: np.ndarray, keys: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, int]:
    """Where a pointer into ``offs`` stands for each key (offsets up to it), and how far the pointers move in all.

    Each row of ``keys`` has one key for each of the positions x and belongs to one pointer. Along an edge a row falls and then
    rises, so its pointer turns at most once; a search for sorted keys begins where the last one ended, in either direction."""
    at = np.searchsorted(offs, keys.ravel(), side="right").reshape(keys.shape)
    return at, int(np.abs(np.diff(at, axis=-1)).sum()) if len(x) > 1 else 0


SHARED = ("neighbour_share", "neighbour_share_near")
PARTIAL = {"edge_batch": partial_search, "edge_sweep": partial_sweep}


def edge_local(g: Graph, e: int, t: int, method: str = "edge_sweep", categories: bool = True, counters: dict | None = None) -> tuple[np.ndarray, np.ndarray]:
    """N and L of all positions of edge e within t."""
    x, mult = g.positions_of(e)
    w = int(g.w[e])
    near = g.near_edges(e, t)
    n, length = own_edge(x, mult, w, min(near.across, FAR), t)
    d_min = near.d_min
    within = d_min <= t
    full = within & (d_min + w + near.w <= t) if categories else np.zeros(len(d_min), bool)
    n, length = n + near.n[full].sum(), length + near.w[full].sum()
    part = near.take(within & ~full)
    dn, dl = partial_sweep(g, part, x, w, t, counters=counters) if method == "edge_sweep" else partial_search(g, part, x, w, t)
    if counters is not None:
        for k, v in (("full", full.sum()), ("partial", (within & ~full).sum()), ("probes", 2 * len(x) * (within & ~full).sum()), ("settled", len(g.search(int(g.p[e]), t)[0]) + len(g.search(int(g.q[e]), t)[0]))):
            counters[k] = counters.get(k, 0) + int(v)
    return n + dn, length + dl


def search_within(offs: np.ndarray, lo: np.ndarray, hi: np.ndarray, key: np.ndarray) -> np.ndarray:
    """For each key a binary search of its own among the sorted ``offs[lo:hi]``: the place behind the last one up to the key."""
    for k in reversed(range(int((hi - lo).max(initial=0)).bit_length())):
        mid = np.minimum(lo + (1 << k), hi)
        lo = np.where(offs[mid - 1] <= key, mid, lo)
    return lo


def local_many(g: Graph, edges: np.ndarray, t: int, method: str = "edge_sweep", categories: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """:func:`edge_local` (or :func:`neighbour_share`) of several edges, one after another in the result. The searches of their ends, the pairs of edges, and the
    partly covered edges of all their positions are each taken together, as many edges at a time as :data:`TABLE` has room for."""
    out_n, out_l = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    step = min(max(1, g.at_once() // 2), 64 if method in SHARED else len(edges) + 1)
    for at in range(0, len(edges), step):
        some = np.asarray(edges[at : at + step], np.int64)
        around = _around(g, some, t, method not in SHARED)
        _, n, length = next(_local_some(g, some, t, [method], categories, around, _beside(g, some, around, t)))
        out_n.append(n)
        out_l.append(length)
    return np.concatenate(out_n), np.concatenate(out_l)


def local_each(g: Graph, edges: np.ndarray, asked: list[tuple[int, str]], categories: bool = True) -> Iterator[tuple[int, str, np.ndarray, np.ndarray, np.ndarray]]:
    """:func:`local_many` at several radii and by several methods: some of the edges at a time, each (t, method) with those edges. The
    distances between them and what is around are found once, at the largest radius, as they do not depend on it; how far each position
    reaches into an edge is found once a radius, as it does not depend on the method. Each way of counting events counts by itself."""
    step = min(max(1, g.at_once() // 2), 64 if any(m in SHARED for _, m in asked) else 256)
    for at in range(0, len(edges), step):
        some = np.asarray(edges[at : at + step], np.int64)
        around = _around(g, some, max(t for t, _ in asked), all(m not in SHARED for _, m in asked))
        beside = _beside(g, some, around, max(t for t, _ in asked))
        for t in dict.fromkeys(t for t, _ in asked):
            for method, n, length in _local_some(g, some, t, [m for at_t, m in asked if at_t == t], categories, around, beside):
                yield t, method, some, n, length


class Around(NamedTuple):
    """Edges with an end in reach of some edges: the pairs (i-th of those, Pairs), each once and in order; the distances across; and the
    locations reached from the ends of the ``mine``-th, ``far`` away (the first ``low`` of them from its p)."""

    i: np.ndarray
    near: Pairs
    across: np.ndarray
    loc: np.ndarray
    mine: np.ndarray
    far: np.ndarray
    low: int


def _around(g: Graph, edges: np.ndarray, t: int, pairs: bool) -> Around:
    n_locs, m = len(g.loc_ids), len(g.edge_ids)
    ends, place = np.unique(np.concatenate([g.p[edges], g.q[edges]]), return_inverse=True)
    sp, sq = place[: len(edges)], place[len(edges) :]
    keys = g.search_many(ends, t)
    dist = g._table
    cuts = np.searchsorted(keys, np.arange(len(ends) + 1) * n_locs)
    from_, mine = np.concatenate([sp, sq]), np.tile(np.arange(len(edges)), 2)
    counts = cuts[from_ + 1] - cuts[from_]
    reached = keys[concat_ranges(cuts[from_], counts)]
    loc, mine, far, low = reached % n_locs, np.repeat(mine, counts), dist[reached], int(counts[: len(edges)].sum())
    if pairs:
        counts = g.adj_start[loc + 1] - g.adj_start[loc]
        pair = np.unique(np.repeat(mine, counts) * m + g.adj_edge[concat_ranges(g.adj_start[loc], counts)])
        i, f = pair // m, pair % m
    else:
        i, f = _every_pair(g, loc, mine)
    i, f = i[other := f != edges[i]], f[other]
    at = lambda s, end: dist[s[i] * n_locs + end[f]]
    near = Pairs(f, g.w[f], g.n[f], at(sp, g.p), at(sp, g.q), at(sq, g.p), at(sq, g.q), 0)
    across = dist[sp * n_locs + g.q[edges]]
    dist[keys] = FAR
    return Around(i, near, across, loc, mine, far, low)


class Beside(NamedTuple):
    """What is near some edges by itself: the pairs (i-th of those, near; near.f counts the edges named here), and of all edges in them the
    offsets, events up to each offset, where the offsets of each edge begin, and both of :class:`Zones`."""

    i: np.ndarray
    near: Pairs
    off: np.ndarray
    cum: np.ndarray
    start: np.ndarray
    begin: np.ndarray
    laid: np.ndarray


def _beside(g: Graph, edges: np.ndarray, around: Around, t: int) -> Beside:
    """In numbers of half the length where all of them have room."""
    m, near = len(g.edge_ids), around.near
    named = np.zeros(m, bool)
    named[near.f] = True
    f = np.flatnonzero(named)
    place = np.empty(m, np.int64)
    place[f] = np.arange(len(f))
    counts = g.pos_start[f + 1] - g.pos_start[f]
    at = concat_ranges(g.pos_start[f], counts)
    begin = np.cumsum(g.w[f] + 2) - (g.w[f] + 2) + 1
    cum = np.append(0, np.cumsum(g.pos_mult[at]))
    most = max(t, int(g.w[edges].max(initial=0)), int(cum[-1]), len(at), int((begin + g.w[f]).max(initial=0)))
    kind, far = (np.int32, 1 << 28) if most < 1 << 28 else (np.int64, FAR)
    short = lambda v: np.minimum(v, far).astype(kind)
    pairs = Pairs(place[near.f], *map(short, (near.w, near.n, near.dpp, near.dpq, near.dqp, near.dqq)), near.across)
    return Beside(around.i, pairs, *map(short, (g.pos_off[at], cum, np.append(0, np.cumsum(counts)), begin, np.repeat(begin, counts) + g.pos_off[at])))


def _local_some(g: Graph, edges: np.ndarray, t: int, methods: list[str], categories: bool, around: Around, beside: Beside) -> Iterator[tuple[str, np.ndarray, np.ndarray]]:
    """N and L within t by each method; ``around`` may be made for a larger radius."""
    places = g.pos_start[edges + 1] - g.pos_start[edges]
    at_pos = concat_ranges(g.pos_start[edges], places)
    who = np.repeat(np.arange(len(edges)), places)
    own = _own_edges(g, edges[who], at_pos, around.across[who], t)
    near, i = beside.near, beside.i
    d_min = near.d_min
    within = d_min <= t
    full = within & (d_min + g.w[edges][i] + near.w <= t) if categories else np.zeros(len(i), bool)
    # whole edges, once for all positions; to the sharing baseline they are as any others
    alike = [m for m in methods if m in SHARED]
    rest = _partial_sums(g, edges, beside, np.flatnonzero(within & ~full), places, at_pos, t, methods)
    whole = _partial_sums(g, edges, beside, np.flatnonzero(full), places, at_pos, t, alike) if alike else {}
    more = [_summed(i[full], v[full], len(edges))[who] for v in (near.n, near.w)]
    for m in methods:
        yield m, *(a + b + c for a, b, c in zip(own, rest[m], whole[m] if m in SHARED else more, strict=True))


def _partial_sums(g: Graph, edges: np.ndarray, beside: Beside, pairs: np.ndarray, places: np.ndarray, at_pos: np.ndarray, t: int, methods: list[str]) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """What some of the pairs add to N and L of each position, by each method; :data:`ROWS` pairs of a pair and a position at a time."""
    size, i, near = len(at_pos), beside.i[pairs], beside.near.take(pairs)
    off, back = (v.astype(near.w.dtype) for v in (g.pos_off[at_pos], np.repeat(g.w[edges], places) - g.pos_off[at_pos]))
    n = {m: np.zeros(size, np.int64) for m in methods}
    by_count = {count: [m for m in methods if COUNTS[m] is count] for count in dict.fromkeys(COUNTS[m] for m in methods)}
    length = np.zeros(size, np.int64)
    begin, per = np.cumsum(places) - places, places[i]
    stop, a = np.cumsum(per), 0
    while a < len(i):
        b = max(a + 1, int(np.searchsorted(stop, (stop[a - 1] if a else 0) + min(ROWS, CHUNK), side="right")))
        some, k = near.take(slice(a, b)), per[a:b]
        here = concat_ranges(begin[i[a:b]], k)
        each = lambda v, k=k: np.repeat(v, k)
        x, x_back, w, n_f = off[here], back[here], each(some.w), each(some.n)
        rp = t - np.minimum(x + each(some.dpp), x_back + each(some.dqp))
        rq = t - np.minimum(x + each(some.dpq), x_back + each(some.dqq))
        reach = np.maximum(rp, 0) + np.maximum(rq, 0)
        whole = reach >= w
        length += _summed(here, np.minimum(reach, w), size)
        # the plain baseline by itself counts out of reach as well
        open_ = ~whole & (n_f > 0)
        open_ = np.flatnonzero(open_ if methods == ["neighbour_share"] else open_ & ((rp >= 0) | (rq >= 0)))
        f, top, all_ = each(some.f)[open_], w[open_], n_f[open_]
        # offsets up to the first key are reached from p; those above the second from q
        keys = np.minimum(np.maximum(rp[open_], -1), top), np.minimum(np.maximum(top - rq[open_] - 1, -1), top)
        sure = np.where(whole, n_f, 0)
        for count, alike in by_count.items():
            below, above = count(beside, f, *keys)
            sure[open_] = below + all_ - above
            found = _summed(here, sure, size)
            for m in alike:
                n[m] += found
        a = b
    return {m: (v, length) for m, v in n.items()}


def _counts_by_search(beside: Beside, f: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, ...]:
    """Events before each key by a binary search of its own in the offsets of its edge, counted from the first edge on."""
    lo, hi = beside.start[f], beside.start[f + 1]
    return tuple(beside.cum[search_within(beside.off, lo, hi, k)] for k in keys)


def _counts_by_sweep(beside: Beside, f: np.ndarray, *keys: np.ndarray) -> tuple[np.ndarray, ...]:
    """The same; the keys of a pair follow one another, and each search begins where the last one ended."""
    begin = beside.begin[f]
    return tuple(beside.cum[np.searchsorted(beside.laid, begin + k, side="right")] for k in keys)


COUNTS = {"edge_sweep": _counts_by_sweep} | dict.fromkeys(("edge_batch", *SHARED), _counts_by_search)


def _summed(at: np.ndarray, values: np.ndarray, size: int) -> np.ndarray:
    """Sums of whole numbers by place; a sum of doubles is exact up to 2 ** 53, which counts and lengths here are far below."""
    return np.bincount(at, values, size).astype(np.int64)


def _every_pair(g: Graph, loc: np.ndarray, mine: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The quadratic pass of the sharing baseline, for up to 64 edges at a time: each of them against all edges of the network, by the
    locations reached (loc from the ``mine``-th). Pairs without a reached end add nothing to any event, and go no further."""
    marks = np.zeros(len(g.loc_ids), np.uint64)
    np.bitwise_or.at(marks, loc, np.uint64(1) << mine.astype(np.uint64))
    both = marks[g.p] | marks[g.q]
    some = np.flatnonzero(both)
    i, k = ((both[some][None, :] >> np.arange(int(mine.max(initial=0)) + 1, dtype=np.uint64)[:, None]) & np.uint64(1)).nonzero()
    return i, some[k]


def _partial_rows(g: Graph, near: Pairs, row: np.ndarray, x: np.ndarray, w_e: np.ndarray, t: int, method: str) -> tuple[np.ndarray, np.ndarray]:
    """N and L that each pair ``row`` adds to a position at x. ``edge_batch``: a binary search per key in the offsets of its edge;
    ``edge_sweep``: the keys of a pair follow one another, and each search begins where the last one ended."""
    back, w, n_f = w_e - x, near.w[row], near.n[row]
    rp = t - np.minimum(x + near.dpp[row], back + near.dqp[row])
    rq = t - np.minimum(x + near.dpq[row], back + near.dqq[row])
    reach = np.maximum(rp, 0) + np.maximum(rq, 0)
    whole = reach >= w
    open_ = np.flatnonzero(~whole & (n_f > 0))
    f = near.f[row[open_]]
    low, high = np.clip(rp[open_], -1, w[open_]), np.clip(w[open_] - rq[open_] - 1, -1, w[open_])
    if method != "edge_sweep":
        below, above = (g.cum[search_within(g.pos_off, g.pos_start[f], g.pos_start[f + 1], k)] for k in (low, high))
    else:
        zones = g.zones()
        below, above = (zones.cum[np.searchsorted(zones.keys, zones.start[f] + k, side="right")] for k in (low, high))
    n = np.where(whole, n_f, 0)
    n[open_] = below + n_f[open_] - above
    return n, np.where(whole, w, reach)


def _own_edges(g: Graph, e: np.ndarray, at_pos: np.ndarray, across: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    """:func:`own_edge` of positions of many edges."""
    x, w, zones = g.pos_off[at_pos], g.w[e], g.zones()
    upto = lambda key: zones.cum[np.searchsorted(zones.keys, zones.start[e] + np.clip(key, -1, w), side="right")] - zones.before[e]
    to_p, to_q = np.minimum(x, w - x + across), np.minimum(w - x, x + across)
    rp, rq = t - to_p, t - to_q
    before_x, upto_x = upto(x - 1), upto(x)
    left = np.where(rp >= x - t, before_x, upto(np.where(rp >= 0, rp, -1)) + before_x - upto(x - t - 1))
    right = np.where(rq >= w - x - t, g.n[e] - upto_x, g.n[e] - upto(np.where(rq >= 0, w - rq, w + 1) - 1) + upto(x + t) - upto_x)
    return left + g.pos_mult[at_pos] + right, np.minimum(x, t + np.maximum(rp, 0)) + np.minimum(w - x, t + np.maximum(rq, 0))


def event_traversal(g: Graph, e: int, t: int) -> tuple[np.ndarray, np.ndarray]:
    """N and L by one shortest-path exploration per position over edges and segments; the plain truth."""
    x, _ = g.positions_of(e)
    out_n, out_l = [], []
    for x0 in x.tolist():
        done: set[tuple] = set()
        heap = [(0, ("x", e, x0))]
        parts: dict[tuple[int, int, int], list[int]] = {}  # reached part of each piece from its low and its high end
        count = 0
        while heap:
            d, v = heapq.heappop(heap)
            if v in done:
                continue
            done.add(v)
            if v[0] == "x":
                count += int(g.pos_mult[g.pos_start[v[1]] + np.searchsorted(g.positions_of(v[1])[0], v[2])])
            for f, lo, hi, from_low, other in _pieces(g, v):
                parts.setdefault((f, lo, hi), [0, 0])[not from_low] = min(t - d, hi - lo)
                if d + hi - lo <= t and other not in done:
                    heapq.heappush(heap, (d + hi - lo, other))
        out_n.append(count)
        out_l.append(sum(min(hi - lo, sum(r)) for (_, lo, hi), r in parts.items()))
    return np.array(out_n, np.int64), np.array(out_l, np.int64)


def _pieces(g: Graph, v: tuple) -> list[tuple]:
    """Edges and segments at a vertex: edge, lo, hi, whether v is the low end, the other vertex. Events on an end of an
    edge are vertices of their own next to the location, at distance 0."""

    def vertex(f: int, k: int, stops: list[int]) -> tuple:
        return ("l", int(g.p[f])) if k < 0 else ("l", int(g.q[f])) if k >= len(stops) else ("x", f, stops[k])

    out = []
    if v[0] == "x":
        stops = g.positions_of(v[1])[0].tolist()
        todo = [(v[1], stops, stops.index(v[2]))]
    else:
        todo = []
        for f in g.adj_edge[g.adj_start[v[1]] : g.adj_start[v[1] + 1]].tolist():
            stops = g.positions_of(f)[0].tolist()
            todo.append((f, stops, -1 if g.p[f] == v[1] else len(stops)))
    for f, stops, k in todo:
        at = [0, *stops, int(g.w[f])]
        for j in (k - 1, k + 1):
            if -1 <= j <= len(stops):
                lo, hi = min(k, j), max(k, j)
                out.append((f, at[lo + 1], at[hi + 1], k < j, vertex(f, j, stops)))
    return out


class Pieces(NamedTuple):
    """Edges cut at their positions. Vertices: the locations, then the positions; for each vertex the pieces at it (from ``start`` on),
    by the vertex at the other end and the length."""

    start: np.ndarray
    other: np.ndarray
    length: np.ndarray

    def at(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which of ``v`` each of their pieces belongs to, and where it stands."""
        counts = self.start[v + 1] - self.start[v]
        return np.repeat(np.arange(len(v)), counts), concat_ranges(self.start[v], counts)


def cut_at_positions(g: Graph) -> Pieces:
    """The pieces of all edges, once for a graph and its positions."""
    if not hasattr(g, "_pieces"):
        n, m, k = len(g.loc_ids), len(g.edge_ids), len(g.pos_edge)
        # an edge's stops in a row: p, its positions, q
        places = g.pos_start[1:] - g.pos_start[:-1]
        p_at = np.arange(m) * 2 + g.pos_start[:-1]
        q_at = p_at + places + 1
        stop, off = np.empty(k + 2 * m, np.int64), np.empty(k + 2 * m, np.int64)
        stop[p_at], off[p_at], stop[q_at], off[q_at] = g.p, 0, g.q, g.w
        x_at = np.arange(k) + 2 * g.pos_edge + 1
        stop[x_at], off[x_at] = n + np.arange(k), g.pos_off
        low = np.delete(np.arange(k + 2 * m), q_at)
        a, b, length = stop[low], stop[low + 1], off[low + 1] - off[low]
        ends = np.concatenate([a, b])
        order = np.argsort(ends, kind="stable")
        g._pieces = Pieces(np.searchsorted(ends[order], np.arange(n + k + 1)), np.concatenate([b, a])[order], np.tile(length, 2)[order])
    return g._pieces


def _explored(pieces: Pieces, source: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    """One exploration from each source, all a step at a time: sorted keys (which source times the vertices, plus the vertex) of what is
    within t, and the table of all distances."""
    size = len(pieces.start) - 1
    dist = np.full(len(source) * size, FAR)
    keys = np.arange(len(source)) * size + source
    dist[keys] = 0
    seen = [keys]
    while len(keys):
        row, at = pieces.at(keys % size)
        to, d = (keys - keys % size)[row] + pieces.other[at], dist[keys][row] + pieces.length[at]
        better = np.flatnonzero((d <= t) & (d < dist[to]))
        to, d = to[better], d[better]
        np.minimum.at(dist, to, d)
        keys = np.unique(to)
        seen.append(keys)
    return np.unique(np.concatenate(seen)), dist


def traverse_many(g: Graph, edges: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    """:func:`event_traversal` of all positions of several edges, one after another in the result. Every position is explored by itself over
    edges and segments, but many of them take their steps together; :data:`CHUNK` bounds the distances held."""
    at_pos = concat_ranges(g.pos_start[edges], g.pos_start[edges + 1] - g.pos_start[edges])
    out_n, out_l = np.zeros(len(at_pos), np.int64), np.zeros(len(at_pos), np.int64)
    some = 64
    a = 0
    while a < len(at_pos):
        source = at_pos[a : a + some]
        local, part = _around_positions(g, source, t)
        size = len(part.start) - 1
        if len(source) > 1 and len(source) * size > CHUNK:
            some = max(1, min(len(source) - 1, CHUNK // size))
            continue
        n_l = _counted(g, part, local, source, t)
        out_n[a : a + len(source)], out_l[a : a + len(source)] = n_l
        a += len(source)
        some = min(2 * some, 4096) if 4 * len(source) * size <= CHUNK else some
    return out_n, out_l


def _around_positions(g: Graph, source: np.ndarray, t: int) -> tuple[np.ndarray, Pieces]:
    """The vertices within t of any of the positions (sorted) and one piece beyond, and the pieces between them, numbered among them."""
    pieces, n = cut_at_positions(g), len(g.loc_ids)
    if not hasattr(g, "_far"):
        g._far = np.full(len(pieces.start) - 1, FAR)
    dist, keys = g._far, n + source
    dist[keys] = 0
    seen = [keys]
    while len(keys):
        row, at = pieces.at(keys)
        to, d = pieces.other[at], dist[keys][row] + pieces.length[at]
        better = np.flatnonzero((d <= t) & (d < dist[to]))
        to, d = to[better], d[better]
        np.minimum.at(dist, to, d)
        keys = np.unique(to)
        seen.append(keys)
    found = np.unique(np.concatenate(seen))
    dist[found] = FAR
    row, at = pieces.at(found)
    local = np.union1d(found, pieces.other[at])
    counts = np.zeros(len(local), np.int64)
    counts[np.searchsorted(local, found)] = pieces.start[found + 1] - pieces.start[found]
    return local, Pieces(np.append(0, np.cumsum(counts)), np.searchsorted(local, pieces.other[at]), pieces.length[at])


def _counted(g: Graph, part: Pieces, local: np.ndarray, source: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
    size, n = len(local), len(g.loc_ids)
    keys, dist = _explored(part, np.searchsorted(local, n + source), t)
    who, v = keys // size, keys % size
    mult = np.where(local >= n, g.pos_mult[np.maximum(local - n, 0)] if len(g.pos_mult) else 0, 0)
    row, at = part.at(v)
    left = (t - dist[keys])[row]
    into = np.minimum(left, part.length[at])
    # a piece entered from both ends counts no more than once
    back = t - dist[(who * size)[row] + part.other[at]]
    twice = np.where(back >= 0, np.maximum(0, into + np.minimum(back, part.length[at]) - part.length[at]), 0)
    k = len(source)
    return _summed(who, mult[v], k), _summed(who[row], into, k) - _summed(who[row], twice, k) // 2


def neighbour_share(g: Graph, e: int, t: int, near_only: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """N and L with the searches shared by all edges of a location: every pair of edges is looked at, in reach or not, and every event
    by itself, without categories. A pair without an end in reach of an end adds nothing to any event; that is seen once for e.

    ``near_only`` counts only where an end is in reach of the event itself."""
    x, mult = g.positions_of(e)
    w = int(g.w[e])
    dp, dq = g.scratch()
    found = [(d, *g.search(int(end), t)) for d, end in ((dp, g.p[e]), (dq, g.q[e]))]
    seen = np.zeros(len(g.loc_ids), bool)
    for d, locs, dist in found:
        d[locs], seen[locs] = dist, True
    every = np.flatnonzero(seen[g.p] | seen[g.q])
    every = every[every != e]
    every = Pairs(every, g.w[every], g.n[every], dp[g.p[every]], dp[g.q[every]], dq[g.p[every]], dq[g.q[every]], int(dp[g.q[e]]))
    for d, locs, _ in found:
        d[locs] = FAR
    n, length = own_edge(x, mult, w, every.across, t)
    event, row = np.repeat(np.arange(len(x)), len(every.f)), np.tile(np.arange(len(every.f)), len(x))
    if near_only:
        near = (np.minimum(*every.end_distances(x, w)) <= t).T.ravel()
        event, row = event[near], row[near]
    dn, dl = _partial_rows(g, every, row, x[event], np.full(len(row), w), t, "edge_batch")
    for total, d in ((n, dn), (length, dl)):
        np.add.at(total, event, d)
    return n, length


def z_values(n: np.ndarray, length: np.ndarray, total_len: int, total_n: int) -> np.ndarray:
    """z scores; infinite without length, NaN where the whole network is in reach or there is one event."""
    n, length = np.asarray(n, float), np.asarray(length, float)
    if total_n <= 1:
        return np.full(n.shape, np.nan)
    with np.errstate(divide="ignore", invalid="ignore"):
        var = total_len * length * (1 - length / total_len) / (total_n - 1)
        z = (n * total_len / (total_n - 1) - length) / np.sqrt(var)
    return np.where(length == 0, np.inf, np.where(length >= total_len, np.nan, z))


def normal_cdf(z: float) -> float:
    return 0.5 * math.erfc(-z / math.sqrt(2))


class Ladder:
    """N and L of one position for any radius up to a bound, from sorted distances; see the closed form in :meth:`length`."""

    def __init__(self, g: Graph, e: int, x: int, near: Pairs, bound: int):
        w = int(g.w[e])
        offs, mult = g.positions_of(e)
        to_p, to_q = min(x, w - x + near.across), min(w - x, x + near.across)
        at_p, at_q = (d[:, 0] for d in near.end_distances(np.array([x]), w))
        # the own edge is cut at x into two ordinary edges; x is an end of both
        end_a = np.concatenate([at_p, at_q, [0, to_p, 0, to_q]])
        both = np.concatenate([at_p + at_q + near.w, [to_p + x, to_q + w - x]])
        self.ends = np.sort(end_a[end_a <= bound])
        self.both = np.sort(both[both <= 2 * bound])
        counts = g.pos_start[near.f + 1] - g.pos_start[near.f]
        at = concat_ranges(g.pos_start[near.f], counts)
        o, m = g.pos_off[at], g.pos_mult[at]
        d = np.minimum(np.repeat(at_p, counts) + o, np.repeat(at_q + near.w, counts) - o)
        own = np.minimum(np.abs(offs - x), np.where(offs < x, to_p + offs, to_q + w - offs))
        d, m = np.concatenate([d, own]), np.concatenate([m, mult])
        keep = d <= bound
        order = np.argsort(d[keep], kind="stable")
        self.dist, self.mult = d[keep][order], m[keep][order]
        self.cum = np.concatenate([[0], np.cumsum(self.mult)])
        self.cum_ends, self.cum_both = (np.concatenate([[0], np.cumsum(v)]) for v in (self.ends, self.both))

    def count(self, t: np.ndarray) -> np.ndarray:
        return self.cum[np.searchsorted(self.dist, t, side="right")]

    def length(self, t: np.ndarray) -> np.ndarray:
        """What is entered from every end, less what is entered from both ends of an edge and counted twice beyond its length."""
        i, j = np.searchsorted(self.ends, t, side="right"), np.searchsorted(self.both, 2 * t, side="right")
        return i * t - self.cum_ends[i] - (2 * t * j - self.cum_both[j])


def settled_all(g: Graph, e: int, limit: int) -> bool:
    """Whether the search from e's ends came to the end of its component within the limit."""
    locs, dist = g.search(int(g.p[e]), limit)
    edges = g.adj_edge[concat_ranges(g.adj_start[locs], g.adj_start[locs + 1] - g.adj_start[locs])]
    reached = np.zeros(len(g.loc_ids), bool)
    reached[locs] = True
    return bool(reached[g.p[edges]].all() and reached[g.q[edges]].all()) and (len(dist) == 0 or int(dist.max()) + 2 * int(g.w[edges].max(initial=0)) <= limit)


PENDING = -1  # radius of a position that the given limit could not settle


def exact_radii(g: Graph, e: int, z_min: float, start: str = "edge_weight", peak: str = "first", gate: str = "final", limit: int | None = None) -> list[tuple]:
    """For each position of e: (offset, mult, start_t, radius, n, len, z, steps, exhausted), hotspots only.

    The radius grows from event to event; the last one before the score first stops to rise is kept (``peak='global'``: the
    one of the largest score). The bound doubles until the answer lies within it, or until ``limit``."""
    w, (xs, mults) = int(g.w[e]), g.positions_of(e)
    open_, out = list(range(len(xs))), []
    bound = 2 * w + 4 * int(g.w.mean())
    while open_:
        bound = min(bound, limit or bound)
        near, everything = g.near_edges(e, bound), settled_all(g, e, bound)
        left = []
        for i in open_:
            x = int(xs[i])
            lad = Ladder(g, e, x, near, bound)
            first = w if start == "edge_weight" else (int(lad.dist[lad.dist > 0][0]) if (lad.dist > 0).any() else bound + 1)
            if first > bound and not everything:
                left.append(i)
                continue
            radii = np.unique(np.concatenate([[first], lad.dist[lad.dist > first]]))
            n, length = lad.count(radii), lad.length(radii)
            z = z_values(n, length, g.total_len, g.total_n)
            if gate == "initial" and not z[0] > z_min:
                continue
            if peak == "global":
                if not everything:
                    left.append(i)
                    continue
                k = int(np.nanargmax(z)) if not np.isnan(z).all() else 0
                steps, ended = len(radii), True
            else:
                falls = np.flatnonzero(~(z[1:] > z[:-1]))
                if not len(falls) and not everything:
                    left.append(i)
                    continue
                k = int(falls[0]) if len(falls) else len(radii) - 1
                steps, ended = k + 2 if len(falls) else len(radii), not len(falls)
            if z[k] > z_min:
                out.append((x, int(mults[i]), first, int(radii[k]), int(n[k]), int(length[k]), float(z[k]), steps, bool(ended and peak == "first")))
        if left and bound == limit:
            return out + [(int(xs[i]), int(mults[i]), w, PENDING, 0, 0, 0.0, 0, False) for i in left]
        open_, bound = left, bound * 2
    return out


def step_radii(g: Graph, e: int, z_min: float, engine: str = "edge_sweep", anchor: str = "p", gate: str = "initial", limit: int | None = None, first: bool = False) -> list[tuple]:
    """As :func:`exact_radii`, but all positions of e together: the radius grows from location to location as seen from an end of e,
    positions drop out once their score stops to rise, and what is fully covered is added once and never looked at again.
    ``first`` adds the score at the first radius."""
    w, (xs, mults) = int(g.w[e]), g.positions_of(e)
    bound = 2 * w + 4 * int(g.w.mean())
    active = np.ones(len(xs), bool)
    best = {k: np.zeros(len(xs), np.int64) for k in ("t", "n", "len", "steps")}
    best_z, first_z = np.full(len(xs), -np.inf), np.full(len(xs), np.nan)
    step, ended = 0, np.zeros(len(xs), bool)
    base_n = base_len = 0
    settled = np.zeros(0, np.int64)
    while active.any():
        bound = min(bound, limit or bound)
        near, everything = g.near_edges(e, bound), settled_all(g, e, bound)
        if len(settled):
            near = near.take(~np.isin(near.f, settled))
        d_min = near.d_min
        ladder = _nearest(g, e, bound) if anchor == "nearest" else g.search(int(g.p[e]), bound)[1]
        rungs = w + np.unique(ladder)
        usable = rungs[rungs <= bound] if not everything else rungs
        while active.any() and step < len(usable):
            t = int(usable[step])
            idx = np.flatnonzero(active)
            x = xs[idx]
            if engine == "neighbour_share":
                n, length = (v[idx] for v in neighbour_share(g, e, t))
            else:
                full = (d_min <= t) & (d_min + w + near.w <= t)
                if full.any():
                    base_n, base_len = base_n + int(near.n[full].sum()), base_len + int(near.w[full].sum())
                    settled = np.concatenate([settled, near.f[full]])
                    near, d_min = near.take(~full), d_min[~full]
                n, length = (v[idx] for v in own_edge(xs, mults, w, near.across, t))
                dn, dl = PARTIAL[engine](g, near.take(d_min <= t), x, w, t)
                n, length = n + base_n + dn, length + base_len + dl
            z = z_values(n, length, g.total_len, g.total_n)
            best["steps"][idx] = step + 1
            if step == 0:
                first_z[idx] = z
            up = z > (z_min if step == 0 and gate == "initial" else best_z[idx])
            if step == 0 and gate != "initial":
                up = np.ones(len(idx), bool)
            hit = idx[up]
            best["t"][hit], best["n"][hit], best["len"][hit], best_z[hit] = t, n[up], length[up], np.where(np.isnan(z[up]), -np.inf, z[up])
            active[idx[~up]] = False
            step += 1
        if everything and active.any():
            ended |= active
            break
        if bound == limit:
            break
        bound *= 2
    pending = active & ~ended
    found = (best_z > z_min) & ~pending
    rows = [(i, (int(xs[i]), int(mults[i]), w, PENDING, 0, 0, 0.0, 0, False)) for i in np.flatnonzero(pending)]
    rows += [(i, (int(xs[i]), int(mults[i]), w, int(best["t"][i]), int(best["n"][i]), int(best["len"][i]), float(best_z[i]), int(best["steps"][i]), bool(ended[i]))) for i in np.flatnonzero(found)]
    return [(*row, float(first_z[i])) if first else row for i, row in rows]


def _nearest(g: Graph, e: int, bound: int) -> np.ndarray:
    d: dict[int, int] = {}
    for end in (g.p[e], g.q[e]):
        locs, dist = g.search(int(end), bound)
        for v, k in zip(locs.tolist(), dist.tolist(), strict=True):
            d[v] = min(k, d.get(v, k))
    return np.fromiter(d.values(), np.int64, len(d))


def likelihood(n: np.ndarray, length: np.ndarray, total_len: int, total_n: int) -> np.ndarray:
    """Log likelihood ratio of n events within a length, 0 where there are no more than expected."""
    n, m = np.asarray(n, float), total_n * np.asarray(length, float) / total_len
    with np.errstate(divide="ignore", invalid="ignore"):
        inner = n * np.log(n / m)
        outer = np.where(total_n > n, (total_n - n) * np.log((total_n - n) / (total_n - m)), 0.0)
    return np.where((n > m) & (m > 0), inner + np.nan_to_num(outer), 0.0)


FIRST, WINDOW = 2048, 16384  # events that a search for the best radius looks at first, and at a time from there
STEPS = 1 << 14  # steps of an edge's surroundings
BIN = 24  # events that a place looks at by one bound


class Whole:
    """Distances from the ends of some edges to all locations, within a bound.

    A way from one of those ends stays on these edges or passes a port, a location where another edge begins. Where ports are few, only
    they search the network, and what is in between is added up; elsewhere every end searches for itself."""

    def __init__(self, g: Graph, edges: np.ndarray, bound: int, if_few: bool = False):
        self.g, self.bound, self.known = g, bound, OrderedDict()
        ends = np.unique(np.concatenate([g.p[edges], g.q[edges]]))
        counts = g.adj_start[ends + 1] - g.adj_start[ends]
        out = ~np.isin(g.adj_edge[concat_ranges(g.adj_start[ends], counts)], edges)
        ports = np.unique(np.repeat(ends, counts)[out])
        self.few = 4 * len(ports) <= len(ends)
        if not self.few:
            if not if_few:
                g.remember(ends, bound)
            return
        self.ends, self.table = ends, self._searched(g, ports)
        inner = Graph.build((edges, g.p[edges], g.q[edges], g.w[edges]), [np.zeros(0, np.int64)] * 3)
        self.inner = self._searched(inner, np.arange(len(ends)))

    def _searched(self, g: Graph, sources: np.ndarray) -> np.ndarray:
        n, out = len(g.loc_ids), np.full((len(sources), len(g.loc_ids)), FAR)
        for at in range(0, len(sources), g.at_once()):
            some = sources[at : at + g.at_once()]
            keys = g.search_many(some, self.bound)
            out[at : at + len(some)].ravel()[keys] = g._table[keys]
            g._table[keys] = FAR
        return out.reshape(len(sources), n)

    def of(self, loc: int) -> np.ndarray:
        """Distances from one of the ends; FAR where they exceed the bound."""
        if loc in self.known:
            self.known.move_to_end(loc)
            return self.known[loc]
        out = np.full(len(self.g.loc_ids), FAR)
        if self.few:
            for row in self.table:
                if row[loc] < FAR:
                    np.minimum(out, row + row[loc], out=out)
            mine = self.inner[np.searchsorted(self.ends, loc)]
            out[self.ends] = np.minimum(out[self.ends], mine)
            out[out > self.bound] = FAR
        else:
            locs, dist = self.g.search(loc, self.bound)
            out[locs] = dist
        self.known[loc] = out
        if len(self.known) > 8:
            self.known.popitem(last=False)
        return out

    def near_edges(self, e: int) -> Pairs:
        """:meth:`Graph.near_edges` of one of the edges."""
        g = self.g
        dp, dq = self.of(int(g.p[e])), self.of(int(g.q[e]))
        nearer = np.minimum(dp, dq)
        near = np.minimum(nearer[g.p], nearer[g.q]) < FAR
        near[e] = False
        ids = np.flatnonzero(near)
        return Pairs(ids, g.w[ids], g.n[ids], dp[g.p[ids]], dp[g.q[ids]], dq[g.p[ids]], dq[g.q[ids]], int(dp[g.q[e]]))


def all_around(g: Graph, edges: np.ndarray, bound: int) -> Iterator[tuple[np.ndarray, Whole]]:
    """Some of the edges at a time, and what is around them: as many as share few ports, else as many as :data:`TABLE` has room for."""
    at = 0
    while at < len(edges):
        some = edges[at : at + 256]
        if not (whole := Whole(g, some, bound, True)).few:
            some = some[: max(1, g.at_once() // 4)]
            whole = Whole(g, some, bound)
        yield some, whole
        at += len(some)


class Surely(NamedTuple):
    """What lies around an edge for certain, in steps of the radius: other edges by the step in which each can come in reach, how near each
    is at least, where the steps begin and end, and the length that every place of the edge reaches at least where they begin."""

    near: Pairs
    d: np.ndarray
    step: np.ndarray
    start: np.ndarray
    end: np.ndarray
    least: np.ndarray


def surely(g: Graph, e: int, bound: int, whole: Whole | None = None) -> Surely:
    near, w = g.near_edges(e, bound) if whole is None else whole.near_edges(e), int(g.w[e])
    shift = max(0, ((int(near.d_min.max(initial=0)) + w + int(near.w.max(initial=0))) // STEPS).bit_length())
    near = near.take(np.argsort((near.d_min >> shift).astype(np.uint16), kind="stable"))
    d = near.d_min
    # from any place of e the nearer end of f is no further than d + w, and from there on f is entered
    enter = d + w
    done = enter + near.w
    size = (int(done.max(initial=w)) >> shift) + 2
    start = np.arange(size) << shift
    up = (1 << shift) - 1
    into = np.zeros(size, np.int64)
    for keys, sign in ((enter, 1), (done, -1)):
        at = (keys + up) >> shift  # the first step that begins no earlier
        into += sign * (start * np.cumsum(np.bincount(at, minlength=size)) - np.cumsum(_summed(at, keys, size)))
    end = np.minimum(start + up, bound)
    end[-1] = bound
    start[0] = 1
    return Surely(near, d, d >> shift, start, end, np.minimum(start, w) + into)


def best_radii(g: Graph, e: int, near: Surely, bound: int, floor: float = -1.0) -> tuple[np.ndarray, ...]:
    """Radius (0: none), n, len and score of the best radius of each position of e, the smallest on ties.

    No radius is left out unseen: within a step of ``near`` a score is at most that of all events that can be in reach and of the
    length that surely is, as it grows with events and falls with length. Where that cannot exceed what every position has, or ``floor``,
    nothing is computed; elsewhere every position is bounded in the same way, and what its own bound leaves is computed."""
    w, (xs, _) = int(g.w[e]), g.positions_of(e)
    events, lengths = (np.concatenate([[0], np.cumsum(v)]) for v in (g.n[near.near.f], near.near.w))
    cut = np.searchsorted(near.step, np.arange(len(near.start) + 1))  # the edges of each step
    most = g.n[e] + events[cut[1:]]
    widest = w + int(near.near.w.max(initial=0))
    upper = likelihood(most, near.least, g.total_len, g.total_n) * (1 + 1e-9) + 1e-6
    todo = near.start <= near.end
    best = tuple(np.zeros(len(xs), np.int64) for _ in range(3)) + (np.full(len(xs), -1.0),)
    a, b = 0, int(np.searchsorted(most, FIRST))
    while True:
        b = min(b, len(upper) - 1)
        who = np.flatnonzero(best[3] <= upper[a : b + 1].max())
        lo, hi = int(near.start[a]), int(min(near.end[b], bound))
        if len(who) and lo <= hi:
            # all before i0 are in reach throughout, none from i1 on is
            i0 = int(cut[max(0, int(np.searchsorted(near.start, lo - widest, side="right")) - 1)]) if lo > widest else 0
            i1 = int(cut[b + 1])
            d, some = near.d[i0:i1], near.near.take(slice(i0, i1))
            full = d + some.w < lo - w
            n, length = int(events[i0] + g.n[some.f[full]].sum()), int(lengths[i0] + some.w[full].sum())
            some = some.take(np.flatnonzero((d <= hi) & ~full))
            cols = int(g.n[e] + len(some.f) + (g.pos_start[some.f + 1] - g.pos_start[some.f]).sum())
            for at in range(0, len(who), per := max(1, CHUNK // cols)):
                part = who[at : at + per]
                found = _best_within(g, e, xs[part], some, n, length, lo, hi, best[3][part])
                better = (found[3] > best[3][part]) | ((found[3] == best[3][part]) & (found[0] < best[0][part]) & (found[0] > 0))
                for v, new in zip(best, found, strict=True):
                    v[part[better]] = new[better]
        todo[a : b + 1] = False
        least = max(floor, float(best[3].min(initial=np.inf)))
        open_ = upper > least
        if least == 0:  # nothing can be less; what is no better only counts at a smaller radius
            open_ = (upper > 1e-6) | (near.start < best[0][best[3] == 0].max(initial=0)) & (floor < 0)
        alive = np.flatnonzero(todo & open_)
        if not len(alive):
            return best
        j = int(alive[np.argmax(upper[alive])])
        # with what is open beside it, as far as a window has room
        beside = alive[np.abs(most[alive] - most[j]) <= WINDOW // 2]
        gap = np.flatnonzero(np.diff(beside) > 1 + WINDOW // 512) + 1
        k = int(np.searchsorted(beside, j))
        cuts = np.concatenate([[0], gap, [len(beside)]])
        i = int(np.searchsorted(cuts, k, side="right"))
        a, b = int(beside[cuts[i - 1]]), int(beside[cuts[i] - 1])


def _best_within(g: Graph, e: int, xs: np.ndarray, near: Pairs, n: int, length: int, lo: int, hi: int, beat: np.ndarray) -> tuple[np.ndarray, ...]:
    """The best of all radii from lo to hi for each of the places xs, with n and length from edges in reach throughout; as :class:`Ladder`,
    for all places together. Radii are bounded by bins of a few events, and left out where they are below ``beat`` or another bin."""
    w, (offs, mult) = int(g.w[e]), g.positions_of(e)
    x, k = xs[:, None], len(xs)
    at_p, at_q = (d.T for d in near.end_distances(xs, w))
    to_p, to_q = np.minimum(x, w - x + near.across), np.minimum(w - x, x + near.across)
    counts = g.pos_start[near.f + 1] - g.pos_start[near.f]
    at = concat_ranges(g.pos_start[near.f], counts)
    row = np.repeat(np.arange(len(near.f)), counts)
    o, m = g.pos_off[at], np.concatenate([g.pos_mult[at], mult])
    d = np.minimum(at_p[:, row] + o, at_q[:, row] + (near.w[row] - o))
    own = np.minimum(np.abs(offs - x), np.where(offs < x, to_p + offs, to_q + w - offs))
    d = np.concatenate([d, own], axis=1)
    out = tuple(np.zeros(k, np.int64) for _ in range(3)) + (np.full(k, -1.0),)
    # bin 0: below lo; bins 1, 2, ...: of equal width; the last: above hi
    width = max(1, -(-(hi - lo + 1) // max(1, d.shape[1] // BIN)))
    bins = -(-(hi - lo + 1) // width)
    in_bin = (np.clip(d, lo - 1, hi + 1) - lo + width) // width
    np.copyto(in_bin, bins + 1, where=d > hi)
    in_bin += np.arange(k)[:, None] * (bins + 2)
    weights = np.broadcast_to(m, d.shape)
    held = _summed(in_bin.ravel(), weights.ravel(), k * (bins + 2)).reshape(k, bins + 2)
    upto = n + np.cumsum(held, axis=1)
    none = np.zeros_like(x)
    ends = np.sort(np.minimum(np.concatenate([at_p, at_q, none, to_p, none, to_q], axis=1), hi + 1), axis=1)
    both = np.sort(np.minimum(np.concatenate([at_p + at_q + near.w, to_p + x, to_q + w - x], axis=1), 2 * hi + 2), axis=1)
    room = 2 * hi + 3
    sums = [(v.shape[1], (v + np.arange(k)[:, None] * room).ravel(), np.concatenate([none, np.cumsum(v, axis=1)], axis=1)) for v in (ends, both)]

    def entered(keys: tuple, at: np.ndarray, r: np.ndarray) -> np.ndarray:
        i = np.searchsorted(keys[1], at + r * room, side="right") - r * keys[0]
        return i * at - keys[2][r, i]

    def reached(t: np.ndarray, r: np.ndarray) -> np.ndarray:
        return length + entered(sums[0], t, r) - entered(sums[1], 2 * t, r)

    held = held[:, 1:-1] > 0
    r, c = held.nonzero()
    if not len(r):
        return out
    first, last = (reached(np.minimum(lo + i * width, hi), r) for i in (c, c + 1))
    count = upto[r, c + 1]
    high, low = (likelihood(count, v, g.total_len, g.total_n) for v in (first, last))
    rows, begin = np.unique(r, return_index=True)
    least = beat.copy()
    least[rows] = np.maximum(beat[rows], np.maximum.reduceat(low, begin) * (1 - 1e-9) - 1e-6)
    kept = high * (1 + 1e-9) + 1e-6 >= least[r]
    keep = np.zeros((k, bins + 2), bool)
    keep[r[kept], c[kept] + 1] = True
    at = np.flatnonzero(keep.ravel()[in_bin.ravel()])
    if not len(at):
        return out
    key = (at // d.shape[1]) * room + d.ravel()[at]
    order = np.argsort(key, kind="stable")
    key, at = key[order], at[order]
    inside, group = np.cumsum(m[at % d.shape[1]]), in_bin.ravel()[at]
    new = np.append(True, group[1:] != group[:-1])
    before = np.append(0, inside)[np.flatnonzero(new)][np.cumsum(new) - 1]
    last = np.append(key[1:] != key[:-1], True)
    r, t = key[last] // room, key[last] % room
    count = upto.ravel()[group[last] - 1] + (inside - before)[last]
    covered = reached(t, r)
    score = likelihood(count, covered, g.total_len, g.total_n)
    rows, first = np.unique(r, return_index=True)
    top = np.maximum.reduceat(score, first)
    hit = np.flatnonzero(score == np.repeat(top, np.diff(np.append(first, len(r)))))
    hit = hit[np.unique(r[hit], return_index=True)[1]]
    for v, new in zip(out, (t, count, covered, score), strict=True):
        v[rows] = new[hit]
    return out


def scan_places(g: Graph, e: int, bound: int | None = None, best: bool = False, whole: Whole | None = None):
    """Every position of e with every candidate radius up to a bound (``best``: that of the highest score, the smallest on ties),
    a position at a time: offset, mult, and arrays of radius, n, len, score."""
    bound = bound or int(g.w.sum())
    places = list(zip(*(v.tolist() for v in g.positions_of(e)), strict=True))
    if best:
        found = best_radii(g, e, surely(g, e, bound, whole), bound)
        for i, (x, m) in enumerate(places):
            yield x, m, *(v[i : i + int(found[0][i] > 0)] for v in found)
        return
    near = g.near_edges(e, bound)
    for x, m in places:
        lad = Ladder(g, e, x, near, bound)
        radii = np.unique(lad.dist[lad.dist > 0])
        n, length = lad.count(radii), lad.length(radii)
        yield x, m, radii, n, length, likelihood(n, length, g.total_len, g.total_n)


def scan_radii(g: Graph, e: int, bound: int | None = None, best: bool = False) -> list[tuple]:
    """:func:`scan_places` as rows: (offset, mult, radius, n, len, score)."""
    return [(x, m, *row) for x, m, *columns in scan_places(g, e, bound, best) for row in zip(*(c.tolist() for c in columns), strict=True)]


def top_scores(layouts: list[Graph], edges: np.ndarray, bound: int | None = None, floors: np.ndarray | None = None) -> np.ndarray:
    """The best score of any position of these edges in each layout of one network, ``floors`` (scores that some position has) where it
    is no higher; an edge's surroundings are searched once for all."""
    g, top = layouts[0], np.zeros(len(layouts)) if floors is None else np.array(floors, float)
    bound = bound or int(g.w.sum())
    for some, whole in all_around(g, edges, bound):
        for e in some:
            near = surely(g, e, bound, whole)
            for k, h in enumerate(layouts):
                if h.pos_start[e + 1] > h.pos_start[e]:
                    top[k] = max(top[k], best_radii(h, e, near, bound, top[k])[3].max())
    return top


def best_of_layouts(g: Graph, layouts: list[Graph], edges: np.ndarray, bound: int) -> Iterator[tuple[int, tuple[np.ndarray, ...]]]:
    """Which layout of one network, and columns edge_id, offset, mult, radius, n, len, score of the best radius of its positions on some of
    the edges; an edge's surroundings are searched once for all layouts."""
    edges = edges[np.any([h.pos_start[edges + 1] > h.pos_start[edges] for h in layouts], axis=0)]
    for some, whole in all_around(g, edges, bound):
        held: list[list[tuple]] = [[] for _ in layouts]
        for e in some:
            near = surely(g, e, bound, whole)
            for h, rows in zip(layouts, held, strict=True):
                x, m = h.positions_of(e)
                if len(x):
                    found = best_radii(h, e, near, bound)
                    any_ = found[0] > 0
                    rows.append(tuple(v[any_] for v in (np.full(len(x), g.edge_ids[e]), x, m, *found)))
        for k, rows in enumerate(held):
            if rows:
                yield k, tuple(np.concatenate(c) for c in zip(*rows, strict=True))
