"""Explorations of many positions together are those of each by itself."""

from __future__ import annotations

import numpy as np
import pytest

from netspot.functions import kernels
from tests.test_best_radius import crowded
from tests.test_chunks import made


@pytest.mark.parametrize("room", [1, 200, 1 << 19])
@pytest.mark.parametrize("t", [0, 1, 13, 40, 10_000])
def test_as_one_by_one(monkeypatch, room, t):
    monkeypatch.setattr(kernels, "CHUNK", room)
    for g in [made(s) for s in range(20)] + [crowded(3, 30, 120)]:
        edges = np.arange(len(g.edge_ids))
        want = [np.concatenate(v) for v in zip(*(kernels.event_traversal(g, e, t) for e in edges), strict=True)]
        got = kernels.traverse_many(g, edges, t)
        assert [v.tolist() for v in got] == [v.tolist() for v in want]


def test_other_positions_on_the_same_network():
    g = crowded(4, 30, 120)
    kernels.traverse_many(g, np.arange(5), 40)
    h = g.laid(g.edge_ids[:3], np.zeros(3, np.int64), np.ones(3, np.int64))
    assert kernels.traverse_many(h, np.arange(3), 40)[0].tolist() == [int(kernels.event_traversal(h, e, 40)[0][0]) for e in range(3)]


def test_steps_are_taken_together(monkeypatch):
    """The queue of one exploration at a time is no longer what a fixed radius runs on."""
    from netspot.operators import fixed

    monkeypatch.setattr(kernels, "event_traversal", lambda *a: pytest.fail("one by one"))
    g = crowded(5, 30, 120)
    assert fixed._kernel("event_traversal", 30, True)(g, np.arange(4))["n"].tolist() == fixed._kernel("edge_sweep", 30, True)(g, np.arange(4))["n"].tolist()
