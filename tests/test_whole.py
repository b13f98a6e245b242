"""Free-radius queries reach the whole input."""

from __future__ import annotations

import functools

import pytest

from netspot import queries
from netspot.operators import free
from netspot.plans import measure

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["free_event_sweep", "free_location_sweep"])
def test_sweeps_end_at_the_whole(spark, name):
    net, pos = queries.planted(spark, SF)
    want = measure.radius_error(free.step_radius(net, pos, queries.ALPHA), free.exact_radius(net, pos, queries.ALPHA)).first()
    got = {r["share"]: r for r in queries.QUERIES[name](spark, SF).collect()}
    assert max(got) == 100 and got[100]["n"] == want["n"] and got[100]["error"] == pytest.approx(want["error"])


def test_centres_take_all_events(spark):
    net, pos = queries.planted(spark, SF)
    want = free.step_radius(net, pos, queries.ALPHA).count()
    assert {(r["centres"], r["rings"]): r["hotspots"] for r in queries.QUERIES["free_centres_sweep"](spark, SF).collect()}[20, 1] == want


@pytest.mark.parametrize("name", ["likelihood_scan", "likelihood_all_radii", "likelihood_significant", "accuracy_step_and_scan"])
def test_scans_take_any_number_of_events(spark, monkeypatch, name):
    monkeypatch.setattr(free, "likelihood_scan", functools.partial(free.likelihood_scan, max_events=5))
    assert queries.QUERIES[name](spark, SF).columns


def test_searches_reach_all_events(spark):
    net, pos = queries.planted(spark, SF)
    assert pos.agg({"mult": "sum"}).first()[0] == spark.read.parquet(f"{SF}/orders.parquet").count()
    rows = lambda df: sorted(tuple(r) for r in df.select("edge_id", "offset", "radius", "n", "len").collect())
    for name, search in (("whole_exact_radius", free.exact_radius), ("whole_step_radius", free.step_radius)):
        assert rows(queries.QUERIES[name](spark, SF)) == rows(search(net, pos, queries.ALPHA, plan="cells", n_cells=3)) != []


@pytest.mark.parametrize("name", ["likelihood_all_radii", "radius_profile"])
def test_profiles_of_every_edge(spark, name):
    _, pos = queries.small(spark, SF)
    assert pos.agg({"mult": "sum"}).first()[0] == spark.read.parquet(f"{SF}/customer.parquet").count()
    edges = lambda df: {r["edge_id"] for r in df.select("edge_id").distinct().collect()}
    assert edges(queries.QUERIES[name](spark, SF)) == edges(pos)
