"""Radii of many edges together are those found edge by edge."""

from __future__ import annotations

import numpy as np
import pytest

from netspot.functions import kernels, radii
from tests.test_best_radius import crowded
from tests.test_chunks import made


def table(columns: dict) -> list[tuple]:
    return sorted(zip(*(c.tolist() for c in columns.values()), strict=True), key=str)


def plain(g, search) -> list[tuple]:
    return sorted(((int(g.edge_ids[e]), *r) for e in range(len(g.edge_ids)) for r in search(e)), key=str)


@pytest.mark.parametrize("room", [(1, 7, 9), (1 << 22, 1 << 19, 1 << 17)])
@pytest.mark.parametrize("limit", [None, 25, 90])
def test_as_edge_by_edge(monkeypatch, room, limit):
    monkeypatch.setattr(kernels, "TABLE", room[0])
    monkeypatch.setattr(kernels, "CHUNK", room[1])
    monkeypatch.setattr(radii, "ROWS", room[2])
    for g in [made(s) for s in range(14)] + [crowded(2, 30, 60)]:
        edges = np.arange(len(g.edge_ids))
        for z_min in (-1e9, 1.0):
            for gate in ("initial", "final"):
                for engine, anchor in (("edge_sweep", "p"), ("edge_batch", "nearest"), ("neighbour_share", "p")):
                    want = plain(g, lambda e: kernels.step_radii(g, e, z_min, engine, anchor, gate, limit, True))
                    got = table(radii.step_many(g, edges, z_min, engine, anchor, gate, limit, True))
                    assert [r for r in got if r[4] >= 0] == [r for r in want if r[4] >= 0], (engine, gate, z_min)
                    assert [r[:5] for r in got if r[4] < 0] == [r[:5] for r in want if r[4] < 0]
                want = plain(g, lambda e: kernels.exact_radii(g, e, z_min, gate=gate, limit=limit))
                assert table(radii.exact_many(g, edges, z_min, gate, limit)) == want
