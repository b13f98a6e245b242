"""Kernels that take many edges together give what they give edge by edge."""

from __future__ import annotations

import numpy as np
import pytest

from netspot.functions import kernels


def made(seed: int) -> kernels.Graph:
    rng = np.random.default_rng(seed)
    n, m, k = rng.integers(2, 12), rng.integers(1, 20), rng.integers(0, 30)
    p = rng.integers(0, n, m)
    q, w = (p + rng.integers(1, n, m)) % n, rng.integers(1, rng.choice([4, 30]), m)
    e = rng.integers(0, m, k)
    at = np.unique(np.stack([e, rng.integers(0, w[e] + 1)]), axis=1) if k else np.zeros((2, 0), int)
    return kernels.Graph.build((np.arange(m) * 3, p, q, w), (at[0] * 3, at[1], rng.integers(1, 4, at.shape[1])), np.arange(n))


@pytest.mark.parametrize("room", [(1, 1), (30, 7), (1 << 20, 1 << 19)])
def test_many_edges_as_one_by_one(monkeypatch, room):
    monkeypatch.setattr(kernels, "TABLE", room[0])
    monkeypatch.setattr(kernels, "CHUNK", room[1])
    for seed in range(40):
        g = made(seed)
        edges = np.arange(len(g.edge_ids))
        for t in (0, 1, 5, 17, 60):
            want = [np.concatenate(v) for v in zip(*(kernels.event_traversal(g, e, t) for e in edges), strict=True)]
            for method in ("edge_sweep", "edge_batch", "neighbour_share", "neighbour_share_near"):
                for categories in (True, False):
                    got = kernels.local_many(g, edges, t, method, categories)
                    assert all((a == b).all() for a, b in zip(got, want, strict=True)), (seed, t, method)


def test_searches_together_as_one_by_one():
    for seed in range(40):
        g, h = made(seed), made(seed)
        g.remember(np.arange(len(g.loc_ids)), 40)
        for s in range(len(g.loc_ids)):
            rows = [dict(zip(*(x.tolist() for x in one.search(s, 25)), strict=True)) for one in (g, h)]
            assert rows[0] == rows[1]
