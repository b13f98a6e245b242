"""Array kernels for radii found per centre, of many edges at a time: what :mod:`kernels` finds edge by edge."""

from __future__ import annotations

import numpy as np

from netspot.functions import kernels
from netspot.functions.kernels import FAR, Around, Graph, concat_ranges

NAMES = ("edge_id", "offset", "mult", "start_t", "radius", "n", "len", "z", "steps", "exhausted")
EDGES = 256  # taken together
ROWS = 1 << 17  # pairs of an edge and a position that a search from event to event looks at together


class _Found:
    """What is kept of some positions, as columns."""

    def __init__(self, *more: str):
        self.names = (*NAMES, *more)
        self.rows: list[tuple] = [(*(np.zeros(0, np.int64) for _ in range(7)), np.zeros(0), np.zeros(0, np.int64), np.zeros(0, bool), *(np.zeros(0) for _ in more))]

    def add(self, g: Graph, edges: np.ndarray, at_pos: np.ndarray, *columns: np.ndarray) -> None:
        self.rows.append((g.edge_ids[edges], g.pos_off[at_pos], g.pos_mult[at_pos], g.w[edges], *columns))

    def pending(self, g: Graph, edges: np.ndarray, at_pos: np.ndarray) -> None:
        none = np.zeros(len(edges), np.int64)
        self.add(g, edges, at_pos, none + kernels.PENDING, none, none, none.astype(float), none, none > 0, *(none.astype(float) for _ in self.names[len(NAMES) :]))

    def columns(self) -> dict:
        return {n: np.concatenate(c) for n, c in zip(self.names, zip(*self.rows, strict=True), strict=True)}


def _batches(g: Graph, edges: np.ndarray, most: int):
    edges = edges[g.pos_start[edges + 1] > g.pos_start[edges]]
    step = min(max(1, g.at_once() // 2), most)
    for at in range(0, len(edges), step):
        some = edges[at : at + step]
        places = g.pos_start[some + 1] - g.pos_start[some]
        yield some, concat_ranges(g.pos_start[some], places), np.repeat(np.arange(len(some)), places)


def _next(g: Graph, edges: np.ndarray, bound: int) -> int:
    return max(2 * bound, 2 * int(g.w[edges].max()) + 4 * int(g.w.mean()))


def step_many(g: Graph, edges: np.ndarray, z_min: float, engine: str = "edge_sweep", anchor: str = "p", gate: str = "initial", limit: int | None = None, first: bool = False) -> dict:
    """:func:`kernels.step_radii` of many edges as columns: each round takes one more rung of all edges that still grow."""
    out = _Found("z_first") if first else _Found()
    for some, at_pos, who in _batches(g, edges, 64 if engine in kernels.SHARED else EDGES):
        _step_some(g, some, at_pos, who, z_min, engine, anchor, gate, limit, first, out)
    return out.columns()


def _step_some(g: Graph, edges: np.ndarray, at_pos: np.ndarray, who: np.ndarray, z_min: float, engine: str, anchor: str, gate: str, limit: int | None, first: bool, out: _Found) -> None:
    k = len(at_pos)
    t, n, length, steps = (np.zeros(k, np.int64) for _ in range(4))
    best, z_first = np.full(k, -np.inf), np.full(k, np.nan)
    active, ended = np.ones(k, bool), np.zeros(k, bool)
    rung = np.zeros(len(edges), np.int64)
    open_, bound = np.arange(len(edges)), int(g.w[edges].max())
    while len(open_):
        bound = min(bound, limit or bound)
        around = kernels._around(g, edges[open_], bound, engine not in kernels.SHARED)
        rungs, cuts = _ladders(g, edges[open_], around, bound, anchor)
        place = np.full(len(edges), -1)
        place[open_] = np.arange(len(open_))
        here = np.flatnonzero(active & (place[who] >= 0))
        while len(here):
            mine = place[who[here]]
            here = here[cuts[mine] + rung[open_[mine]] < cuts[mine + 1]]
            if not len(here):
                break
            at = np.unique(place[who[here]])
            te = np.full(len(open_), -1)
            te[at] = rungs[cuts[at] + rung[open_[at]]]
            # the baseline counts for all events of an edge
            asked = here if engine not in kernels.SHARED else np.flatnonzero(np.isin(place[who], at))
            counts = _counts(g, edges[open_], around, place[who[asked]], at_pos[asked], te, engine)
            new_n, new_len = (v[np.searchsorted(asked, here)] for v in counts)
            z = kernels.z_values(new_n, new_len, g.total_len, g.total_n)
            start = rung[who[here]] == 0
            z_first[here[start]] = z[start]
            steps[here] = rung[who[here]] + 1
            up = z > np.where(start & (gate == "initial"), z_min, best[here])
            if gate != "initial":
                up |= start
            hit = here[up]
            t[hit], n[hit], length[hit], best[hit] = te[place[who[hit]]], new_n[up], new_len[up], np.where(np.isnan(z[up]), -np.inf, z[up])
            active[here[~up]] = False
            rung[open_[at]] += 1
            here = hit
        open_ = np.unique(who[active & ~ended])
        whole = np.array([kernels.settled_all(g, int(e), bound) for e in edges[open_]], bool)
        ended |= active & np.isin(who, open_[whole])
        open_ = open_[~whole]
        if bound == limit or not len(open_):
            break
        bound = _next(g, edges[open_], bound)
    left = active & ~ended
    out.pending(g, edges[who[left]], at_pos[left])
    hot = np.flatnonzero((best > z_min) & ~left)
    out.add(g, edges[who[hot]], at_pos[hot], t[hot], n[hot], length[hot], best[hot], steps[hot], ended[hot], *([z_first[hot]] if first else []))


def _ladders(g: Graph, edges: np.ndarray, around: Around, bound: int, anchor: str) -> tuple[np.ndarray, np.ndarray]:
    """The rungs of each edge up to the bound, one edge after another, and where each edge's begin."""
    mine, far = around.mine, around.far
    if anchor == "nearest":
        key = mine * len(g.loc_ids) + around.loc
        order = np.lexsort((far, key))
        order = order[np.unique(key[order], return_index=True)[1]]
        mine, far = mine[order], far[order]
    else:
        mine, far = mine[: around.low], far[: around.low]
    t = far + g.w[edges][mine]
    keys = np.unique((mine * (bound + 1) + t)[t <= bound])
    return keys % (bound + 1), np.searchsorted(keys, np.arange(len(edges) + 1) * (bound + 1))


def _rows_of(i: np.ndarray, who: np.ndarray, size: int, most: int):
    """Pairs (their edges in ``i``, in order) with the places of the same edge (``who``, in order), some at a time: pair, place."""
    per_edge = np.bincount(who, minlength=size)
    begin, per = (np.cumsum(per_edge) - per_edge)[i], per_edge[i]
    stop = np.cumsum(per)
    a = 0
    while a < len(i):
        b = max(a + 1, int(np.searchsorted(stop, (stop[a - 1] if a else 0) + most)))
        yield np.repeat(np.arange(a, b), per[a:b]), concat_ranges(begin[a:b], per[a:b])
        a = b


def _counts(g: Graph, edges: np.ndarray, around: Around, who: np.ndarray, at_pos: np.ndarray, te: np.ndarray, method: str) -> tuple[np.ndarray, np.ndarray]:
    """N and L of some places (``who``: their edges, in order), each at its edge's radius ``te`` (below 0: not asked)."""
    i, near = around.i, around.near
    shared = method in kernels.SHARED
    if shared:
        reached = around.far <= te[around.mine]
        m = len(g.edge_ids)
        j, f = kernels._every_pair(g, around.loc[reached], around.mine[reached])
        within = np.isin(i * m + near.f, j * m + f)
    else:
        within = near.d_min <= te[i]
    i, near = i[within], near.take(within)
    full = np.zeros(len(i), bool) if shared else near.d_min + g.w[edges][i] + near.w <= te[i]
    n, length = kernels._own_edges(g, edges[who], at_pos, around.across[who], te[who])
    n, length = (v + kernels._summed(i[full], add[full], len(edges))[who] for v, add in ((n, near.n), (length, near.w)))
    i, near = i[~full], near.take(~full)
    for row, here in _rows_of(i, who, len(edges), kernels.CHUNK):
        dn, dl = kernels._partial_rows(g, near, row, g.pos_off[at_pos[here]], g.w[edges[i[row]]], te[i[row]], method)
        n, length = n + kernels._summed(here, dn, len(n)), length + kernels._summed(here, dl, len(n))
    return n, length


def exact_many(g: Graph, edges: np.ndarray, z_min: float, gate: str = "final", limit: int | None = None) -> dict:
    """:func:`kernels.exact_radii` of many edges as columns, from the own edge's length to the first maximum. Most scores stop to rise
    within a few events, so that the first look goes little further than the edge is long."""
    out = _Found()
    slack = max(1, -(-2 * g.total_len // max(1, g.total_n)))
    for some, at_pos, who in _batches(g, edges, EDGES):
        open_, bound = np.arange(len(at_pos)), int(g.w[some].max()) + slack
        while len(open_):
            bound = min(bound, limit or bound)
            far = open_[g.w[some[who[open_]]] > bound]  # only where the limit lies below
            out.pending(g, some[who[far]], at_pos[far])
            open_ = np.setdiff1d(open_, far)
            live, mine = np.unique(who[open_], return_inverse=True)
            left, last = _exact_some(g, some[live], at_pos[open_], mine, bound, z_min, gate, out)
            asked = np.unique(mine[left])
            whole = np.zeros(len(live), bool)
            whole[asked] = [kernels.settled_all(g, int(e), bound) for e in some[live[asked]]]
            ends = whole[mine[left]]
            t, n, length, z, steps = (c[ends] for c in last)
            hot = z > z_min
            done = open_[left[ends]][hot]
            out.add(g, some[who[done]], at_pos[done], *(c[hot] for c in (t, n, length, z, steps)), np.ones(len(done), bool))
            open_ = open_[left[~ends]]
            if bound == limit:
                out.pending(g, some[who[open_]], at_pos[open_])
                break
            if len(open_):
                bound = _next(g, some[who[open_]], bound)
    return out.columns()


def _exact_some(g: Graph, edges: np.ndarray, at_pos: np.ndarray, who: np.ndarray, bound: int, z_min: float, gate: str, out: _Found) -> tuple[np.ndarray, tuple]:
    """Keeps what is settled within the bound; returns the places that are not, and the last radius of each with all that belongs to it."""
    around = kernels._around(g, edges, bound, True)
    near_to = around.near.d_min <= bound
    i, near = around.i[near_to], around.near.take(near_to)
    per = np.bincount(i, minlength=len(edges))[who] + 1
    stop, lefts, lasts, a = np.cumsum(per), [np.zeros(0, np.int64)], [], 0
    while a < len(who):
        b = max(a + 1, int(np.searchsorted(stop, (stop[a - 1] if a else 0) + ROWS)))
        lo, hi = np.searchsorted(i, [who[a], who[b - 1] + 1])
        left, last = _exact_group(g, edges, at_pos[a:b], who[a:b], i[lo:hi], near.take(slice(lo, hi)), around.across, bound, z_min, gate, out)
        lefts.append(left + a)
        lasts.append(last)
        a = b
    return np.concatenate(lefts), tuple(np.concatenate(c) for c in zip(*lasts, strict=True)) if lasts else (np.zeros(0, np.int64),) * 5


def _exact_group(g: Graph, edges: np.ndarray, at_pos: np.ndarray, who: np.ndarray, i: np.ndarray, near: kernels.Pairs, across: np.ndarray, bound: int, z_min: float, gate: str, out: _Found) -> tuple[np.ndarray, tuple]:
    k = len(at_pos)
    me, x, w = edges[who], g.pos_off[at_pos], g.w[edges[who]]
    first = w
    # ends of other edges, as far away as the bound
    pair, at = next(_rows_of(i, who, len(edges), 1 << 60), (np.zeros(0, np.int64),) * 2)
    at_p = np.minimum(x[at] + near.dpp[pair], (w - x)[at] + near.dqp[pair])
    at_q = np.minimum(x[at] + near.dpq[pair], (w - x)[at] + near.dqq[pair])
    keep = np.minimum(at_p, at_q) <= bound
    pair, at, at_p, at_q = pair[keep], at[keep], at_p[keep], at_q[keep]
    w_f, all_ = near.w[pair], np.arange(k)
    to_p, to_q = np.minimum(x, w - x + across[who]), np.minimum(w - x, x + across[who])
    none = np.zeros(k, np.int64)
    # the own edge is cut at x into two ordinary edges; x is an end of both
    ends = _Beyond(np.concatenate([at, at, all_, all_, all_, all_]), np.concatenate([at_p, at_q, none, to_p, none, to_q]), first, bound)
    both = _Beyond(np.concatenate([at, all_, all_]), np.concatenate([at_p + at_q + w_f, to_p + x, to_q + w - x]), 2 * first, 2 * bound)
    # events on them, and on the own edge
    counts = g.pos_start[near.f[pair] + 1] - g.pos_start[near.f[pair]]
    y, row = concat_ranges(g.pos_start[near.f[pair]], counts), np.repeat(np.arange(len(pair)), counts)
    d, to = np.minimum(at_p[row] + g.pos_off[y], at_q[row] + w_f[row] - g.pos_off[y]), at[row]
    counts = g.pos_start[me + 1] - g.pos_start[me]
    y_own, own = concat_ranges(g.pos_start[me], counts), np.repeat(all_, counts)
    o = g.pos_off[y_own]
    d_own = np.minimum(np.abs(o - x[own]), np.where(o < x[own], to_p[own] + o, (to_q + w)[own] - o))
    d, to, m = np.concatenate([d, d_own]), np.concatenate([to, own]), g.pos_mult[np.concatenate([y, y_own])]
    keep = d <= first[to]
    n0 = kernels._summed(to[keep], m[keep], k)
    keep = ~keep & (d <= bound)
    d, to, m = d[keep], to[keep], m[keep]
    order = np.argsort(key := to * (bound + 1) + d, kind="stable")
    key, m = key[order], np.cumsum(m[order])
    last = np.flatnonzero(np.append(key[1:] != key[:-1], True)[: len(key)])
    key, m = key[last], np.append(0, m[last])
    # a row for the first radius of each place and for each event distance beyond it
    per = np.bincount(key // (bound + 1), minlength=k)
    begin = np.cumsum(per) - per
    start = begin + all_
    of = np.repeat(all_, per + 1)
    t, n = np.zeros(len(of), np.int64), np.zeros(len(of), np.int64)
    t[start], n[start] = first, n0
    rest = np.ones(len(of), bool)
    rest[start] = False
    t[rest], n[rest] = key % (bound + 1), n0[of[rest]] + m[1:] - m[begin][of[rest]]
    count_e, sum_e = ends.upto(of, t)
    count_b, sum_b = both.upto(of, 2 * t)
    length = count_e * t - sum_e - (2 * t * count_b - sum_b)
    z = kernels.z_values(n, length, g.total_len, g.total_n)
    falls = np.flatnonzero((of[1:] == of[:-1]) & ~(z[1:] > z[:-1]))
    who_falls, at_first = np.unique(of[falls], return_index=True)
    falls = falls[at_first]
    wanted = np.ones(k, bool) if gate != "initial" else z[start] > z_min
    hot = falls[(z[falls] > z_min) & wanted[who_falls]]
    c = of[hot]
    out.add(g, me[c], at_pos[c], t[hot], n[hot], length[hot], z[hot], hot - start[c] + 2, np.zeros(len(c), bool))
    wanted[who_falls] = False
    left = np.flatnonzero(wanted)
    end = start[left] + per[left]
    return left, (t[end], n[end], length[end], z[end], per[left] + 1)


class _Beyond:
    """Values of some places: number and sum of those up to ``first``, and the others up to ``bound`` in order."""

    def __init__(self, of: np.ndarray, values: np.ndarray, first: np.ndarray, bound: int):
        k, self.room = len(first), bound + 1
        low = values <= first[of]
        self.count, self.sum = np.bincount(of[low], minlength=k), kernels._summed(of[low], values[low], k)
        keep = ~low & (values <= bound)
        self.keys = np.sort(of[keep] * self.room + values[keep])
        self.begin = np.searchsorted(self.keys, np.arange(k) * self.room)
        self.sums = np.append(0, np.cumsum(self.keys % self.room))

    def upto(self, of: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at, begin = np.searchsorted(self.keys, of * self.room + t, side="right"), self.begin[of]
        return self.count[of] + at - begin, self.sum[of] + self.sums[at] - self.sums[begin]
