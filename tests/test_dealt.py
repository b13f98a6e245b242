"""Parts of a network dealt out by arrays: the same results, made once for several layouts on a network."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from netspot import queries
from netspot.common import cut
from netspot.operators import free, overlay, reach
from netspot.sources import layouts

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def net(spark):
    return queries.written(layouts.grid(spark, SF))


def rows(df):
    return sorted(map(tuple, df.select("edge_id", "offset", "radius", "n", "len", "steps", "exhausted").collect()))


def test_parts_are_made_once(spark, net, monkeypatch):
    made, plain = [], reach._members_by_arrays
    monkeypatch.setattr(reach, "_members_by_arrays", lambda *a: made.append(a[2]) or plain(*a))
    for centres in (5, 20):
        pos = cut(overlay.positions(layouts.planted_orders(spark, SF, net, centres)))
        got = free.compared(net, pos, 0.94, plan="cells", n_cells=3)
        want = free.compared(net, pos, 0.94, plan="broadcast")
        assert [rows(df) for df in got] == [rows(df) for df in want]
        assert rows(want[0]) and rows(want[1])
    assert made.count(made[0]) == 1


def test_parts_are_whole(net):
    cells = {r["loc_id"]: r["cell"] for r in reach.cell_of(net, 4).collect()}
    assert len(cells) == net.locations.count() and 2 <= len(set(cells.values())) <= 8
    near = {r["loc"]: [] for r in reach.bounded(net, 150, strategy="broadcast").select("loc").collect()}
    for r in reach.bounded(net, 150, strategy="broadcast").collect():
        near[r["loc"]].append(cells[r["src"]])
    want = {(c, r["edge_id"]) for r in net.edges.collect() for end in (r["p"], r["q"]) for c in near[end]}
    starts = reach.cell_of(net, 4).select("cell", F.col("loc_id"))
    assert {tuple(r) for r in reach._members_by_arrays(net, starts, 150).select("cell", "edge_id").collect()} == want
