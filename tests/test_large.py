"""Queries on networks and results too large for one worker, made so by smaller limits."""

from __future__ import annotations

from pyspark.sql import functions as F

from netspot import queries
from netspot.functions import kernels
from netspot.operators import free, reach

SF = "/root/testdata/sf0.001"


def test_isodistance_in_sql_takes_any_number_of_events(spark, monkeypatch):
    want = sorted(map(tuple, queries.QUERIES["sql_isodistance"](spark, SF).collect()))
    monkeypatch.setattr(reach.fits, "__defaults__", (None, 3, 5))
    assert sorted(map(tuple, queries.QUERIES["sql_isodistance"](spark, SF).collect())) == want != []


def test_levels_take_one_search(spark, monkeypatch):
    net, pos = queries.planted(spark, SF)
    want = [(a, *free.step_radius(net, pos, a).agg(F.count(F.lit(1)), F.sum("radius")).first()) for a in (0.90, 0.98)]
    calls, search = [], free._radii
    monkeypatch.setattr(free, "_radii", lambda *a, **o: calls.append(1) or search(*a, **o))
    got = [tuple(r) for r in queries.QUERIES["whole_free_alpha_sweep"](spark, SF).orderBy("alpha_min").collect()]
    assert len(got) == 5 and [got[0], got[-1]] == want and len(calls) == 1


def test_radii_leave_a_worker_part_by_part(monkeypatch):
    g = kernels.Graph.build(([0, 1], [0, 1], [1, 2], [50, 50]), ([0] * 40 + [1] * 40, [*range(40)] * 2, [1] * 80))
    whole = [(e, *r) for e in (0, 1) for r in kernels.scan_radii(g, e)]
    monkeypatch.setattr(free, "PART", 60)
    parts = list(free._profiles(g, g.edge_ids, None, False))
    assert max(len(p["radius"]) for p in parts) < 60 + 80 and len(parts) > 10
    assert [tuple(r) for p in parts for r in zip(*(c.tolist() for c in p.values()), strict=True)] == whole


def test_relational_reads_written_inputs(spark):
    out = queries.QUERIES["local_stat_relational"](spark, SF)
    assert "parquet" not in out._jdf.queryExecution().optimizedPlan().toString().lower()
    rows = lambda df: sorted(map(tuple, df.collect()))
    assert rows(out) == rows(queries.QUERIES["local_stat_sweep"](spark, SF)) != []
