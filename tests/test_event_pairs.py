"""Distances from event to event without a shuffle."""

from __future__ import annotations

import pytest

from netspot import queries
from netspot.operators import reach

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("layout", [queries.planted, queries.small])
def test_pairs_equal_the_joins(spark, monkeypatch, layout):
    net, pos = layout(spark, SF)
    want = reach.event_to_event(pos, net, reach.event_to_location(pos, net, reach.bounded(net, 300), 300), 300)
    rows = lambda df: sorted(map(tuple, df.select("edge_id", "offset", "edge_id2", "offset2", "mult2", "d").collect()))
    want = rows(want)
    assert rows(reach.event_pairs(net, pos, 300, plan="broadcast")) == want != []
    assert rows(reach.event_pairs(net, pos, 300, plan="cells", n_cells=3)) == want


def test_rows_are_not_shuffled(spark):
    plan = queries.QUERIES["whole_event_distances"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan


def test_rows_of_a_cell_leave_part_by_part(spark):
    net, pos = queries.planted(spark, SF)
    calls = spark.sparkContext.accumulator(0)

    def kernel(g, edges):
        calls.add(1)
        assert len(edges) <= 256
        return {"edge_id": g.edge_ids[edges]}

    reach.over_edges(net, pos, kernel, "edge_id long", 200, "cells", n_cells=1).collect()
    again = reach.over_edges(queries.layouts.grid(spark, "/root/testdata/sf0.01"), queries.planted(spark, "/root/testdata/sf0.01")[1], kernel, "edge_id long", 50, "cells", n_cells=2)
    assert again.count() > 2 * 256 and calls.value > 3
