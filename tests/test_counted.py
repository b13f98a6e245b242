"""What a sweep counts: reach is found once for all methods, and what is surely below the level stays in the workers."""

from __future__ import annotations

import numpy as np
import pytest

from netspot import queries
from netspot.functions import kernels, stat
from netspot.operators import fixed
from tests.test_chunks import made

SF = "/root/testdata/sf0.001"


def test_reach_once_for_all_methods(monkeypatch):
    g, asked, calls = made(3), [(t, m) for t in (5, 17) for m in ("edge_sweep", "edge_batch", "neighbour_share")], []
    plain = kernels._partial_sums
    monkeypatch.setattr(kernels, "_partial_sums", lambda *a: calls.append(a[-1]) or plain(*a))
    assert len(list(kernels.local_each(g, np.arange(len(g.edge_ids)), asked))) == len(asked)
    # partly covered edges once a radius, and whole ones only for the baseline, which knows no whole edges
    assert calls == [["edge_sweep", "edge_batch", "neighbour_share"], ["neighbour_share"]] * 2


@pytest.mark.parametrize("room", [1, 5, 1 << 15])
def test_in_parts(monkeypatch, room):
    monkeypatch.setattr(kernels, "ROWS", room)
    for seed in range(10):
        g = made(seed)
        edges = np.arange(len(g.edge_ids))
        for t in (0, 5, 17, 60):
            want = [kernels.edge_local(g, e, t) for e in edges]
            for _, _, _, *got in kernels.local_each(g, edges, [(t, "edge_sweep"), (t, "edge_batch")]):
                for k in range(2):
                    assert (got[k] == np.concatenate([w[k] for w in want])).all(), (seed, t)


@pytest.mark.parametrize("options", [{"plan": "broadcast"}, {"plan": "cells", "n_cells": 3}])
def test_low_scores_stay(spark, options, monkeypatch):
    monkeypatch.setattr(fixed, "ROWS", 50)
    net, pos = queries.planted(spark, SF)
    z_min = stat.z_of(queries.ALPHA)
    every = stat.finalise(fixed.local_stats(net, pos, [(200, "edge_sweep"), (400, "edge_batch")], **options), stat.network_totals(net, pos)).toPandas()
    some = fixed.local_stats(net, pos, [(200, "edge_sweep"), (400, "edge_batch")], least=z_min, **options).toPandas()
    key = ["t", "method", "edge_id", "offset", "mult", "n", "len"]
    hot = every[every.z > z_min]
    assert 0 < len(hot) < len(every) and len(some) < len(every)
    assert set(map(tuple, hot[key].to_numpy().tolist())) <= set(map(tuple, some[key].to_numpy().tolist()))
    low = every[every.z < z_min - 1e-3]
    assert not set(map(tuple, low[key].to_numpy().tolist())) & set(map(tuple, some[key].to_numpy().tolist()))
