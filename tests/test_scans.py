"""Scans of several layouts in one pass are those of each."""

from __future__ import annotations

from netspot import queries
from netspot.common import cut
from netspot.functions import kernels
from netspot.operators import free, overlay
from netspot.sources import layouts

SF = "/root/testdata/sf0.001"


def test_layouts_share_their_surroundings(spark, monkeypatch):
    net = queries.written(layouts.ring(spark, SF))
    events = cut(layouts.small_customers(spark, SF, net))
    some = [cut(overlay.positions(layouts.sample(events, "event_id", s))) for s in (20, 100)]
    some.insert(1, some[0].limit(0))
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    want = [rows(free.likelihood_scan(net, p)) for p in some]
    assert [rows(df) for df in free.likelihood_scans(net, some)] == want
    monkeypatch.setattr(free.reach, "MAX_POSITIONS", 10)  # together too many
    monkeypatch.setattr(free.reach, "fits", lambda *a, **k: True)
    assert [rows(df) for df in free.likelihood_scans(net, some)] == want


def test_one_search_for_all(monkeypatch):
    from tests.test_best_radius import crowded
    import numpy as np

    g, seen = crowded(1), []
    plain = kernels.surely
    monkeypatch.setattr(kernels, "surely", lambda *a: seen.append(a[1]) or plain(*a))
    h = g.laid(g.edge_ids[[0, 3]], np.array([1, 2]), np.array([1, 1]))
    found = list(kernels.best_of_layouts(g, [g, h], np.arange(10), g.total_len))
    assert len(seen) == len(set(seen)) and {k for k, _ in found} == {0, 1}
