"""Several radii and methods in one pass give what each gives by itself."""

from __future__ import annotations

import numpy as np
import pytest

from netspot import queries
from netspot.functions import kernels, stat
from netspot.operators import fixed, reach
from tests.test_chunks import made

SF = "/root/testdata/sf0.001"
ASKED = [(t, m) for t in (60, 0, 17, 5) for m in ("edge_sweep", "edge_batch", "neighbour_share", "neighbour_share_near")]


@pytest.mark.parametrize("room", [(30, 7), (1 << 20, 1 << 19)])
def test_each_as_alone(monkeypatch, room):
    monkeypatch.setattr(kernels, "TABLE", room[0])
    monkeypatch.setattr(kernels, "CHUNK", room[1])
    for seed in range(40):
        g = made(seed)
        edges = np.arange(len(g.edge_ids))
        got = list(kernels.local_each(g, edges, ASKED))
        for t, m in ASKED:
            mine = [r for r in got if r[:2] == (t, m)]
            assert (np.concatenate([r[2] for r in mine]) == edges).all()
            for k, want in zip((3, 4), kernels.local_many(g, edges, t, m), strict=True):
                assert (np.concatenate([r[k] for r in mine]) == want).all(), (seed, t, m)


@pytest.mark.parametrize("options", [{"plan": "broadcast"}, {"plan": "cells", "n_cells": 3}])
def test_counts_of_each(spark, options):
    net, pos = queries.planted(spark, SF)
    asked = [(t, m) for t in (200, 400) for m in queries.METHODS]
    got = {(r["t"], r["method"]): tuple(r)[2:] for r in fixed.counted(net, pos, asked, queries.ALPHA, **options).collect()}
    assert set(got) == set(asked)
    for t, m in asked:
        hot = stat.hotspots(stat.finalise(fixed.local_stat(net, pos, t, method=m), stat.network_totals(net, pos)), queries.ALPHA).toPandas()
        assert got[t, m] == (len(hot), hot.mult.sum(), hot.n.sum(), hot.len.sum())


@pytest.mark.parametrize("name, passes", [("hotspots_radius_sweep", 1), ("hotspots_radius_sweep_uniform", 1), ("hotspots_radius_sweep_crowded_wide", 1), ("hotspots_alpha_by_radius", 1), ("event_sweep", 5), ("location_sweep", 5)])
def test_one_pass_a_layout(spark, monkeypatch, name, passes):
    calls, plain = [], reach.over_edges
    monkeypatch.setattr(reach, "over_edges", lambda *a, **o: calls.append(1) or plain(*a, **o))
    assert queries.QUERIES[name](spark, SF).columns
    assert len(calls) == passes
