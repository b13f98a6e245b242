"""What keeps the methods going beyond one machine: cells, rounds, pointers, checks."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from netspot.common import cut
from netspot.functions import kernels, stat
from netspot.model import EDGES, POSITIONS, BadInput, Network
from netspot.operators import fixed, free, reach
from netspot.sources import example, tables
from tests.test_properties import graph, random_case


def shuffled(spark, seed: int, side: int = 9, lengths=(1, 2, 5, 40, 90, 300)):
    """A grid whose ids say nothing about the map, with edges from 1 to 300 long."""
    rng = random.Random(seed)
    ids = rng.sample(range(-(10**9), 10**9), side * side)
    at = lambda i, j: ids[i * side + j]
    ends = [(at(i, j), at(i + 1, j)) for i in range(side - 1) for j in range(side)] + [(at(i, j), at(i, j + 1)) for i in range(side) for j in range(side - 1)]
    edges = [(10 * k, p, q, rng.choice(lengths)) for k, (p, q) in enumerate(ends)]
    positions = sorted({(e, rng.randint(0, w)) for e, _, _, w in edges for _ in range(rng.randint(0, 3))})
    net = tables.network_of(spark.createDataFrame(edges, EDGES))
    return Network(cut(net.locations), cut(net.edges)), cut(spark.createDataFrame([(e, o, rng.randint(1, 2)) for e, o in positions], POSITIONS))


def rows(df, *names):
    return sorted(map(tuple, df.select(*names).collect()))


@pytest.mark.parametrize("coarse", [reach.MAX_EDGES, 30])
def test_cells_are_connected_and_about_equal(spark, coarse):
    net, _ = shuffled(spark, 1)
    cells = {r["loc_id"]: r["cell"] for r in reach.cell_of(net, 6, coarse).collect()}
    assert len(cells) == 81
    near: dict[int, list[int]] = {}
    for r in net.edges.collect():
        near.setdefault(r["p"], []).append(r["q"])
        near.setdefault(r["q"], []).append(r["p"])
    for cell in set(cells.values()):
        own = {v for v, c in cells.items() if c == cell}
        seen, todo = set(), [min(own)]
        while todo:
            v = todo.pop()
            if v not in seen:
                seen.add(v)
                todo += [u for u in near[v] if u in own]
        assert seen == own and len(own) <= 2 * -(-81 // 6) + 4
    assert 4 <= len(set(cells.values())) <= 12


def test_parts_without_neighbours_are_put_together():
    part = reach.grow(np.array([0]), np.array([1]), np.arange(40), np.ones(40, np.int64), 10)
    assert part[0] == part[1] and max(np.bincount(part)) <= 20 and len(set(part.tolist())) <= 8


def test_all_plans_agree_on_shuffled_ids(spark, monkeypatch):
    net, pos = shuffled(spark, 2)
    for t in (3, 60):
        want = rows(reach.bounded(net, t, strategy="broadcast"), "src", "loc", "d")
        assert rows(reach.bounded(net, t, strategy="relax"), "src", "loc", "d") == want
        assert rows(reach.bounded(net, t, strategy="cells"), "src", "loc", "d") == want
    names = ("edge_id", "offset", "mult", "n", "len")
    assert rows(fixed.local_stat(net, pos, 120, plan="cells", n_cells=5), *names) == rows(fixed.local_stat(net, pos, 120), *names)
    names = ("edge_id", "offset", "radius", "n", "len")
    assert rows(free.likelihood_scan(net, pos, max_radius=100, plan="cells"), *names) == rows(free.likelihood_scan(net, pos, max_radius=100), *names)


def test_searches_agree_on_shuffled_ids(spark):
    net, pos = shuffled(spark, 4, 5, (60, 90))
    names = ("edge_id", "offset", "radius", "n", "len", "steps")
    assert rows(free.step_radius(net, pos, 0.8, plan="cells", n_cells=3, first_bound=400), *names) == rows(free.step_radius(net, pos, 0.8, plan="broadcast"), *names)


def test_rounds_and_room_are_bounded(spark, monkeypatch):
    net, pos = shuffled(spark, 3)
    start = net.locations.limit(1).select(F.col("loc_id").alias("src"), "loc_id", F.lit(0).cast("long").alias("d"))
    with pytest.raises(reach.TooFar):
        reach._relax(net, start, 2_000, max_rounds=3)
    monkeypatch.setattr(reach, "MAX_EDGES", 20)
    assert not reach.fits(net, max_edges=20)
    with pytest.raises(reach.TooFar):
        fixed.local_stat(net, pos, 2_000, plan="cells", n_cells=3)
    with pytest.raises(reach.TooFar):
        reach.over_edges(net, pos, lambda g, e: {}, POSITIONS, None, "cells")


def test_pointers_move_as_told():
    for seed in range(20):
        edges, positions = random_case(random.Random(500 + seed))
        g = graph(edges, positions)
        for e in range(len(edges)):
            x, _ = g.positions_of(e)
            if not len(x):
                continue
            for t in (2, 6, 15):
                counted: dict[str, int] = {}
                kernels.edge_local(g, e, t, counters=counted)
                near = g.near_edges(e, t)
                part = near.take((near.d_min <= t) & ~(near.d_min + int(g.w[e]) + near.w <= t))
                at_p, at_q = part.end_distances(x, int(g.w[e]))
                moves = 0
                for j, f in enumerate(part.f):
                    offs = g.positions_of(f)[0].tolist()
                    for keys in (t - at_p[j], part.w[j] - (t - at_q[j]) - 1):
                        stood = [sum(o <= min(max(k, -1), part.w[j]) for o in offs) for k in keys]
                        moves += sum(abs(a - b) for a, b in zip(stood, stood[1:], strict=False))
                assert counted["moves"] == moves


def test_memory_goes_with_positions_not_lengths():
    m = 1_000
    g = kernels.Graph.build((range(m), range(m), range(1, m + 1), [10**12] * m), (list(range(m)), [5 * 10**11] * m, [1] * m))
    n, length = kernels.edge_local(g, 10, 10**12)
    assert n.tolist() == [3] and length.tolist() == [2 * 10**12]
    assert sum(v.nbytes for v in g.__dict__.values() if isinstance(v, np.ndarray)) < 10**6


def test_cache_is_bounded_by_what_it_holds(monkeypatch):
    monkeypatch.setattr(kernels, "CACHED", 50)
    g = kernels.Graph.build((range(30), range(30), range(1, 31), [1] * 30), ([3], [0], [1]))
    for v in range(30):
        g.search(v, 5)
        g.laid([1], [0], [1]).search(v, 6)
    assert g.cache.held == sum(len(x[1]) for x in g.cache.values()) <= 50


def test_inputs_are_checked_at_entry(spark):
    net, pos = example.load(spark)
    off = spark.createDataFrame([(0, 10_000, 1)], POSITIONS)
    for options in ({}, {"method": "relational"}, {"plan": "cells", "n_cells": 2}):
        with pytest.raises(BadInput):
            fixed.local_stat(net, off, 5, **options).count()
    with pytest.raises(BadInput):
        free.step_radius(net, off, 0.9).count()
    again = Network(net.locations, net.edges.unionByName(net.edges.limit(1)))
    for options in ({}, {"method": "relational"}, {"plan": "cells"}):
        with pytest.raises(BadInput):
            fixed.local_stat(again, pos, 5, **options).count()


def test_significance_must_exceed_the_level(spark):
    net, pos = example.load(spark)
    rows_ = free.likelihood_scan(net, pos, trials=4).collect()
    top = max(r["sig"] for r in rows_)
    assert free.likelihood_scan(net, pos, top, trials=4).count() == 0 < free.likelihood_scan(net, pos, top - 0.01, trials=4).count()


def test_binomial_law():
    from fractions import Fraction
    from math import comb

    for m, p in ((1, 0.3), (7, 0.5), (60, 0.01), (60, 0.93)):
        f = Fraction(p)
        total = Fraction(0)
        for k in range(m + 1):
            total += comb(m, k) * f**k * (1 - f) ** (m - k)
            assert stat.binomial_cdf(np.array([k]), np.array([m]), np.array([p]))[0] == pytest.approx(float(total), abs=1e-12)
    assert stat.binomial_cdf(np.array([-1, 5, 3]), np.array([4, 5, 5]), np.array([0.5, 0.5, 0.0])).tolist() == [0.0, 1.0, 1.0]
    big = stat.binomial_cdf(np.array([3e8 - 14491, 3e8 + 14491]), np.array([1e9, 1e9]), np.array([0.3, 0.3]))
    assert big == pytest.approx([0.158655, 0.841345], abs=1e-4)  # one standard deviation on either side
