"""The search for the best radius leaves parts out only where they cannot win."""

from __future__ import annotations

import numpy as np
import pytest

from netspot.functions import kernels
from tests.test_chunks import made


def crowded(seed: int, n: int = 60, k: int = 400) -> kernels.Graph:
    """A ring with chords, and a few edges with many events."""
    rng = np.random.default_rng(seed)
    i = np.arange(n)
    p, q = np.concatenate([i, i[::5]]), np.concatenate([(i + 1) % n, (i[::5] + 4) % n])
    w = rng.integers(5, 30, len(p))
    e = np.where(rng.random(k) < 0.3, rng.integers(0, 2, k) * 30, rng.integers(0, len(p), k))
    at = np.unique(np.stack([e, rng.integers(0, w[e] + 1)]), axis=1)
    return kernels.Graph.build((np.arange(len(p)), p, q, w), (at[0], at[1], rng.integers(1, 9, at.shape[1])), i)


@pytest.mark.parametrize("room", [(1, 1), (8, 16), (512, 2048)])
@pytest.mark.parametrize("bound", [None, 1, 40])
def test_best_is_the_best_of_all(monkeypatch, room, bound):
    monkeypatch.setattr(kernels, "FIRST", room[0])
    monkeypatch.setattr(kernels, "WINDOW", room[1])
    for g in [made(s) for s in range(25)] + [crowded(1)]:
        for e in range(len(g.edge_ids)):
            want = []
            for x, m, t, n, length, score in kernels.scan_places(g, e, bound):
                if len(t):
                    k = int(np.argmax(score))
                    want.append((x, m, t[k], n[k], length[k], score[k]))
            assert kernels.scan_radii(g, e, bound, True) == want


def test_few_radii_are_looked_at(monkeypatch):
    g, seen = crowded(7, 3_000, 6_000), []
    monkeypatch.setattr(kernels, "FIRST", 64)
    plain = kernels._best_within
    monkeypatch.setattr(kernels, "_best_within", lambda g, e, xs, near, *a: seen.append(len(near.f) * len(xs)) or plain(g, e, xs, near, *a))
    edges = range(1_000, 1_005)
    got = [kernels.scan_radii(g, e, None, True) for e in edges]
    assert sum(seen) < sum(len(r) for r in got) * len(g.edge_ids) / 4


def test_top_of_several_layouts():
    layouts = [crowded(s) for s in (1, 2)]
    layouts = [layouts[0], layouts[0].laid(layouts[1].pos_edge, np.minimum(layouts[1].pos_off, layouts[0].w[layouts[1].pos_edge]), layouts[1].pos_mult)]
    edges = np.arange(len(layouts[0].edge_ids))
    want = [max(s for e in edges for *_, s in kernels.scan_radii(g, e)) for g in layouts]
    assert kernels.top_scores(layouts, edges).tolist() == want
    floors = np.array([want[0] - 0.5, want[1] + 1])
    assert kernels.top_scores(layouts, edges, None, floors).tolist() == [want[0], want[1] + 1]


@pytest.mark.parametrize("bound", [None, 1, 40, 300])
def test_few_ports_search_for_all(bound):
    """Where a run of edges has few ways out, only those search the network; distances and best radii stay the same."""
    g = crowded(5, 200, 900)
    edges = np.flatnonzero((g.p >= 30) & (g.q >= 30) & (g.p < 100) & (g.q < 100))
    whole = kernels.Whole(g, edges, bound or int(g.w.sum()))
    assert whole.few and len(whole.table) <= 12
    for some, around in kernels.all_around(g, edges, bound or int(g.w.sum())):
        for e in some:
            want, got = g.near_edges(e, bound or int(g.w.sum())), around.near_edges(e)
            for v in ("f", "dpp", "dpq", "dqp", "dqq"):
                assert getattr(got, v).tolist() == getattr(want, v).tolist(), v
            rows = [(x, m, *(c.tolist() for c in columns)) for x, m, *columns in kernels.scan_places(g, e, bound, True, around)]
            assert rows == [(x, m, *(c.tolist() for c in columns)) for x, m, *columns in kernels.scan_places(g, e, bound, True)]


@pytest.mark.parametrize("steps", [4, 64])
def test_wide_steps_leave_nothing_out(monkeypatch, steps):
    monkeypatch.setattr(kernels, "STEPS", steps)
    monkeypatch.setattr(kernels, "BIN", 3)
    test_best_is_the_best_of_all(monkeypatch, (8, 16), None)
