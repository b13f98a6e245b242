"""Random and awkward networks: all methods agree with the plain definition, and with each other."""

from __future__ import annotations

import heapq
import random

import numpy as np
import pytest

from netspot.functions import kernels
from netspot.functions.kernels import Graph

METHODS = {
    "sweep": lambda g, e, t: kernels.edge_local(g, e, t, "edge_sweep"),
    "batch": lambda g, e, t: kernels.edge_local(g, e, t, "edge_batch"),
    "no categories": lambda g, e, t: kernels.edge_local(g, e, t, "edge_sweep", False),
    "share": kernels.neighbour_share,
    "share, near only": lambda g, e, t: kernels.neighbour_share(g, e, t, True),
    "traversal": kernels.event_traversal,
}


def plain(edges, positions, e, x, t):
    """Distances over unit steps of the whole network; nothing in common with the kernels."""
    adj: dict = {}
    for i, p, q, w in edges:
        for k in range(w):
            a = ("l", p) if k == 0 else (i, k)
            b = ("l", q) if k + 1 == w else (i, k + 1)
            adj.setdefault(a, []).append((b, (i, k)))
            adj.setdefault(b, []).append((a, (i, k)))
    ends = {i: (p, q, w) for i, p, q, w in edges}

    def node(i, o):
        p, q, w = ends[i]
        return ("l", p) if o == 0 else ("l", q) if o == w else (i, o)

    dist = {node(e, x): 0}
    heap = [(0, 0, node(e, x))]
    tick = 0
    while heap:
        d, _, u = heapq.heappop(heap)
        if d > dist[u]:
            continue
        for v, _ in adj.get(u, []):
            if d + 1 < dist.get(v, 1 << 60):
                dist[v] = d + 1
                tick += 1
                heapq.heappush(heap, (d + 1, tick, v))
    n = sum(m for i, o, m in positions if dist.get(node(i, o), 1 << 60) <= t)
    length = 0
    for i, (_, _, w) in ends.items():
        for k in range(w):
            a, b = dist.get(node(i, k), 1 << 60), dist.get(node(i, k + 1), 1 << 60)
            length += min(1, max(t - a, 0) + max(t - b, 0))
    return n, length


def random_case(rng):
    n = rng.randint(2, 7)
    edges, i = [], 0
    for v in range(1, n):
        if rng.random() < 0.9:
            edges.append((i, rng.randrange(v), v, rng.randint(1, 9)))
            i += 1
    for _ in range(rng.randint(0, 4)):
        a, b = rng.sample(range(n), 2)
        edges.append((i, a, b, rng.choice([1, 4, 12, 25])))  # parallel ones and ones longer than the way round
        i += 1
    if not edges:
        edges = [(0, 0, 1, 5)]
    positions = {(rng.choice(edges)[0], None) for _ in range(rng.randint(1, 8))}
    width = {e[0]: e[3] for e in edges}
    pos = sorted({(e, rng.choice([0, width[e], rng.randint(0, width[e])])) for e, _ in positions for _ in range(2)})
    return edges, [(e, o, rng.randint(1, 3)) for e, o in pos]


def graph(edges, positions):
    return Graph.build(list(zip(*edges, strict=True)), list(zip(*positions, strict=True)))


@pytest.mark.parametrize("seed", range(25))
def test_all_methods_equal_the_definition(seed):
    rng = random.Random(seed)
    edges, positions = random_case(rng)
    g = graph(edges, positions)
    for e in range(len(edges)):
        xs, _ = g.positions_of(e)
        for t in (0, 1, 3, 5, 8, 13, 40, 200):
            want = [plain(edges, positions, int(g.edge_ids[e]), int(x), t) for x in xs]
            for name, f in METHODS.items():
                n, length = f(g, e, t)
                assert list(zip(n.tolist(), length.tolist(), strict=True)) == want, (name, e, t)


@pytest.mark.parametrize("seed", range(15))
def test_ladder_gives_the_same_for_every_radius(seed):
    rng = random.Random(100 + seed)
    edges, positions = random_case(rng)
    g = graph(edges, positions)
    for e in range(len(edges)):
        for x in g.positions_of(e)[0].tolist():
            lad = kernels.Ladder(g, e, x, g.near_edges(e, 300), 300)
            for t in (1, 2, 4, 7, 11, 18, 60):
                n, length = lad.count(np.array([t]))[0], lad.length(np.array([t]))[0]
                assert (n, length) == plain(edges, positions, int(g.edge_ids[e]), x, t)


@pytest.mark.parametrize("seed", range(10))
def test_monotone_scaled_and_turned(seed):
    rng = random.Random(200 + seed)
    edges, positions = random_case(rng)
    g = graph(edges, positions)
    width = {e[0]: e[3] for e in edges}
    turned = graph([(i, q, p, w) for i, p, q, w in edges], [(e, width[e] - o, m) for e, o, m in positions])
    scaled = graph([(i, p, q, 3 * w) for i, p, q, w in edges], [(e, 3 * o, m) for e, o, m in positions])
    for e in range(len(edges)):
        before = None
        for t in (0, 2, 5, 9, 20):
            n, length = kernels.edge_local(g, e, t)
            assert (n >= 1).all() and (length <= g.total_len).all()
            if before is not None:
                assert (n >= before[0]).all() and (length >= before[1]).all()
            before = n, length
            n2, l2 = kernels.edge_local(turned, e, t)
            assert n.tolist() == n2[::-1].tolist() and length.tolist() == l2[::-1].tolist()
            n3, l3 = kernels.edge_local(scaled, e, 3 * t)
            assert n.tolist() == n3.tolist() and (3 * length).tolist() == l3.tolist()


def test_pointer_turns_at_most_once_and_counts_right():
    rng = random.Random(5)
    for _ in range(50):
        offs = np.array(sorted(rng.sample(range(60), rng.randint(1, 20))))
        rise = sorted(rng.sample(range(-5, 70), 6))
        keys = np.array(rise + rise[::-1])
        got, moves = kernels.sweep_pointers(np.arange(len(keys)), keys, offs)
        assert got.tolist() == np.searchsorted(offs, keys, side="right").tolist()
        assert moves <= 2 * len(offs)


@pytest.mark.parametrize("seed", range(10))
def test_step_search_reports_what_the_fixed_radius_gives(seed):
    rng = random.Random(300 + seed)
    edges, positions = random_case(rng)
    g = graph(edges, positions)
    for e in range(len(edges)):
        for row in kernels.step_radii(g, e, -5.0):
            x, t, n, length = row[0], row[3], row[4], row[5]
            i = g.positions_of(e)[0].tolist().index(x)
            got = kernels.edge_local(g, e, t)
            assert (got[0][i], got[1][i]) == (n, length)
        shared = kernels.step_radii(g, e, -5.0, "neighbour_share")
        assert shared == kernels.step_radii(g, e, -5.0, "edge_batch") == kernels.step_radii(g, e, -5.0)


def test_exact_search_stops_at_the_first_fall():
    rng = random.Random(9)
    for _ in range(10):
        edges, positions = random_case(rng)
        g = graph(edges, positions)
        for e in range(len(edges)):
            for x, _m, first, radius, n, length, _z, steps, _ex in kernels.exact_radii(g, e, -1e9):
                dist = sorted({d for d in range(1, 400) if plain_count(edges, positions, g, e, x, d)} | {first})
                ladder = [d for d in dist if d >= first]
                z = [kernels.z_values(*map(np.array, plain(edges, positions, int(g.edge_ids[e]), x, t)), g.total_len, g.total_n).item() for t in ladder[: steps + 1]]
                k = ladder.index(radius)
                assert all(b > a for a, b in zip(z[:k], z[1 : k + 1], strict=True))
                assert k + 1 >= len(z) or not z[k + 1] > z[k]
                assert plain(edges, positions, int(g.edge_ids[e]), x, radius) == (n, length)


def plain_count(edges, positions, g, e, x, d):
    lad = kernels.Ladder(g, e, x, g.near_edges(e, 400), 400)
    return d in set(lad.dist.tolist())
