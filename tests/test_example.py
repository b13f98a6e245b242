"""The worked example: every number known by hand."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from netspot.functions import stat
from netspot.operators import fixed, free, overlay, pairs, reach
from netspot.sources import example

NAMES = {c: i for i, c in enumerate(example.LOCATIONS)}


@pytest.fixture(scope="module")
def net_pos(spark):
    net, pos = example.load(spark)
    return net, pos.cache()


def by_name(spark, df):
    return {r["name"]: r for r in example.events(spark).join(df, ["edge_id", "offset"]).collect()}


def test_totals(net_pos):
    row = stat.network_totals(*net_pos).first()
    assert (row["total_len"], row["n_events"], row["n_locations"], row["n_edges"]) == (116, 13, 11, 12)
    assert row["rho"] == pytest.approx(0.1034, abs=5e-5)


@pytest.mark.parametrize("method", fixed.METHODS)
def test_fixed_radius(spark, net_pos, method):
    totals = stat.network_totals(*net_pos)
    at = {t: by_name(spark, stat.finalise(fixed.local_stat(*net_pos, t, method=method), totals)) for t in (5, 10, 15)}
    a = at[5]["a"]
    assert (a["n"], a["len"], round(a["k"], 4), round(a["var"], 2)) == (3, 10, 29.0, 88.33)
    assert a["sig"] == pytest.approx(0.9783, abs=2e-4)
    i = at[10]["i"]
    assert (i["n"], i["len"]) == (2, 20)
    assert i["sig"] == pytest.approx(0.479, abs=5e-4)
    expected = {"a": (9, 42, 87.0, 0.9974), "b": (7, 43, 67.67, 0.9364), "d": (5, 45, 48.33, 0.5809)}
    for name, (n, length, k, sig) in expected.items():
        r = at[15][name]
        assert (r["n"], r["len"], round(r["k"], 2)) == (n, length, k)
        assert r["sig"] == pytest.approx(sig, abs=1e-4)
    hot = by_name(spark, fixed.hotspots(*net_pos, 15, 0.90, method=method))
    assert {"a", "b"} <= set(hot) and "d" not in hot


def test_quantile(net_pos):
    totals = stat.network_totals(*net_pos)
    q = totals.select(stat.k_quantile(F.lit(10), 0.90, F.col("total_len"), F.col("n_events"))).first()[0]
    assert q == pytest.approx(22.04, abs=0.01)


def test_pairs(net_pos):
    net, pos = net_pos
    far = reach.bounded(net, 15, strategy="relax")
    seen = {r["loc"] for r in far.filter(F.col("src").isin(NAMES["J"], NAMES["S"])).collect()}
    assert seen == {NAMES[c] for c in "FGHJRSZ"}
    cats = pairs.categorise(pairs.with_bounds(pairs.candidates(net, far), net, stat.edge_counts(net, pos)), 15)
    mine = {r["f"]: r for r in cats.filter("e = 0").collect()}
    assert {f for f, r in mine.items() if r["cat"] == 1} == {1, 2, 4, 5}
    assert 9 not in mine and 11 not in mine
    assert (mine[6]["d_min"], mine[6]["d_max"]) == (8, 25)
    wide = pairs.with_bounds(pairs.candidates(net, reach.bounded(net, 50)), net, stat.edge_counts(net, pos)).filter("e = 6 and f = 9").first()
    assert (wide["d_min"], wide["d_max"]) == (8, 46)


def test_own_and_full(net_pos):
    net, pos = net_pos
    own = fixed.own_edge(net, pos, 15).filter("edge_id = 0").collect()
    cats, _ = fixed.categorised_pairs(net, pos, 15)
    full = fixed.fold_full(cats).filter("e = 0").first()
    assert {(r["n"] + full["n"], r["len"] + full["len"]) for r in own} == {(3, 22)}


def test_distances(spark, net_pos):
    net, pos = net_pos
    far = reach.event_to_location(pos, net, reach.bounded(net, 60), 60)
    o = {r["loc"]: r["d"] for r in far.filter("edge_id = 8 and offset = 10").collect()}
    assert (o[NAMES["H"]], o[NAMES["B"]]) == (8, 10)
    d = reach.event_to_event(pos, net, far, 60).filter("edge_id = 8 and offset = 10 and edge_id2 = 3").first()
    assert d["d"] == 10  # over H: 8, then 2 along the other edge


def test_candidate_radii(net_pos):
    got = sorted(r["radius"] for r in free.radius_candidates(*net_pos, 0, 6).collect())
    assert got == [3, 5, 10, 11, 12, 13, 14, 15, 25, 29, 30]


@pytest.mark.parametrize("plan", ["broadcast", "cells"])
def test_free_radius(spark, net_pos, plan):
    step = by_name(spark, free.step_radius(*net_pos, 0.80, plan=plan, n_cells=3))
    exact = by_name(spark, free.exact_radius(*net_pos, 0.80, plan=plan, n_cells=3))
    for found in (step, exact):
        assert [found[c]["radius"] for c in "abd"] == [7, 7, 7]
        assert [round(found[c]["sig"], 4) for c in "abd"] == [0.9154, 0.8936, 0.8445]
        assert (found["a"]["n"], found["a"]["len"], found["a"]["start_t"]) == (3, 14, 7)
    strict = by_name(spark, free.step_radius(*net_pos, 0.90, plan=plan, n_cells=3))
    assert "a" in strict and not {"b", "d"} & set(strict)


def test_variants(spark, net_pos):
    assert by_name(spark, free.exact_radius(*net_pos, 0.90, start="nearest_event"))["a"]["radius"] == 5
    top = by_name(spark, free.exact_radius(*net_pos, 0.90, peak="global"))["a"]
    assert top["radius"] == 15 and round(top["sig"], 4) == 0.9974


def test_isodistance_and_segments(net_pos):
    net, pos = net_pos
    parts = fixed.isodistance(net, pos, 0, 6, 15).collect()
    assert sum(r["hi"] - r["lo"] for r in parts) == 42
    assert {r["edge_id"] for r in parts if r["whole"]} == {0, 1, 2, 4, 5}
    seg = overlay.segments(net, pos).collect()
    assert sum(r["hi"] - r["lo"] for r in seg) == 116
    assert sum(r["kind"] == "segment" for r in seg) == stat.network_totals(net, pos).first()["n_segments"]
