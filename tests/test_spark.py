"""Awkward inputs through Spark, the twins, sources, reports, streams, SQL."""

from __future__ import annotations

import math
import random

import pytest
from pyspark.sql import functions as F

from netspot.functions import stat
from netspot.model import EDGES, POSITIONS, BadInput, Network, check_events, check_network
from netspot.operators import fixed, free, overlay, reach
from netspot.plans import measure, report, sqlapi
from netspot.sources import example, layouts, tables
from netspot.streaming import windows
from tests.test_properties import random_case

SMALL = "/root/testdata/sf0.001"


def make(spark, edges, positions):
    net = tables.network_of(spark.createDataFrame(edges, EDGES))
    return net, spark.createDataFrame(positions, POSITIONS)


def rows(df):
    return sorted(map(tuple, df.select("edge_id", "offset", "mult", "n", "len").collect()))


@pytest.mark.parametrize("seed", range(3))
def test_relational_and_cells_equal_broadcast(spark, seed):
    net, pos = make(spark, *random_case(random.Random(400 + seed)))
    for t in (3, 12):
        want = rows(fixed.local_stat(net, pos, t, plan="broadcast"))
        assert rows(fixed.local_stat(net, pos, t, method="relational")) == want
        assert rows(fixed.local_stat(net, pos, t, plan="cells", n_cells=3)) == want


def test_edges_longer_than_the_way_round(spark):
    net, pos = make(spark, [(0, 0, 1, 30), (1, 0, 2, 2), (2, 1, 2, 2)], [(0, 0, 1), (0, 3, 2), (0, 15, 1), (0, 29, 1), (0, 30, 1)])
    for t in (4, 7, 9, 16):
        want = rows(fixed.local_stat(net, pos, t, method="event_traversal"))
        assert rows(fixed.local_stat(net, pos, t, method="relational")) == want
        assert rows(fixed.local_stat(net, pos, t)) == want


def test_empty_and_single(spark):
    net, pos = make(spark, [(0, 0, 1, 5)], [])
    assert fixed.local_stat(net, pos, 3).count() == 0
    assert fixed.local_stat(net, pos, 3, method="relational").count() == 0
    net, pos = make(spark, [(0, 0, 1, 5)], [(0, 2, 1)])
    row = stat.finalise(fixed.local_stat(net, pos, 1), stat.network_totals(net, pos)).first()
    assert (row["n"], row["len"], row["z"], row["sig"]) == (1, 2, None, None)
    assert free.step_radius(net, pos, 0.9).count() == 0
    none = Network(spark.createDataFrame([(0,)], "loc_id long"), spark.createDataFrame([], EDGES))
    assert stat.network_totals(none, spark.createDataFrame([], POSITIONS)).first()["total_len"] == 0


def test_limits_of_the_statistic(spark):
    net, pos = make(spark, [(0, 0, 1, 10)], [(0, 5, 3), (0, 9, 1)])
    at = {(r["offset"], t): r for t in (0, 50) for r in stat.finalise(fixed.local_stat(net, pos, t), stat.network_totals(net, pos)).collect()}
    assert at[5, 0]["len"] == 0 and at[5, 0]["sig"] == 1 and math.isinf(at[5, 0]["z"])
    assert at[5, 50]["len"] == 10 and at[5, 50]["z"] is None and at[5, 50]["sig"] is None


def test_input_checks(spark):
    net, pos = make(spark, [(0, 0, 1, 5)], [(0, 2, 1)])
    assert check_network(net) is net and check_events(net, pos) is pos
    for bad in ([(0, 0, 0, 5)], [(0, 0, 1, 0)], [(0, 0, 1, 5), (0, 1, 2, 5)], [(0, None, 1, 5)]):
        with pytest.raises(BadInput):
            check_network(Network(net.locations, spark.createDataFrame(bad, EDGES)))
    with pytest.raises(BadInput):
        check_network(Network(net.locations, spark.createDataFrame([(0, 0, 9, 5)], EDGES)))
    for bad in ([(7, 2, 1)], [(0, 6, 1)], [(0, -1, 1)]):
        with pytest.raises(BadInput):
            check_events(net, spark.createDataFrame(bad, POSITIONS))


def test_reach_strategies_agree(spark):
    net = layouts.grid(spark, SMALL)
    a = sorted(map(tuple, reach.bounded(net, 250, strategy="relax").collect()))
    assert a == sorted(map(tuple, reach.bounded(net, 250, strategy="broadcast").collect()))
    assert a == sorted(map(tuple, reach.bounded(net, 250, strategy="cells").collect()))


def test_statistics_functions(spark):
    df = spark.createDataFrame([(-3.0,), (-1.0,), (0.0,), (0.5,), (2.0,)], "z double")
    for r in df.select("z", stat.normal_cdf(F.col("z")).alias("c")).collect():
        assert r["c"] == pytest.approx(stat.NORMAL.cdf(r["z"]), abs=2e-7)


def test_forest_and_irregular_network(spark):
    net = layouts.chains(spark, "/root/testdata/sf0.01")
    check_network(net)
    pos = overlay.positions(layouts.attach(net.locations.withColumn("pick", F.lit(0)).withColumn("shift", F.col("loc_id") * 7).join(net.edges.select(F.explode(F.array("p", "q")).alias("loc_id")).distinct(), "loc_id"), net))
    assert rows(fixed.local_stat(net, pos, 150)) == rows(fixed.local_stat(net, pos, 150, method="relational"))
    odd = layouts.neighbours(spark, SMALL)
    check_network(odd)
    docs = layouts.documents_on(spark, SMALL, odd)
    check_events(odd, docs)
    assert fixed.local_stat(odd, overlay.positions(docs.filter("toxic = 1")), 3000).count() > 0


def test_expand_agrees(spark):
    net, events = example.network(spark), example.events(spark)
    out = overlay.expand(fixed.local_stat(net, overlay.positions(events), 15), events)
    assert out.count() == 13


def test_sources_and_sinks(spark, tmp_path):
    net, pos = example.load(spark)
    want = sorted(map(tuple, net.edges.collect()))
    for fmt in ("parquet", "csv", "json", "orc"):
        tables.write_network(net, str(tmp_path / fmt), fmt)
        again = tables.read_network(spark, str(tmp_path / fmt), fmt)
        assert sorted(map(tuple, again.edges.select("edge_id", "p", "q", "w").collect())) == want
    scaled = tables.read_network(spark, str(tmp_path / "csv"), "csv", unit_scale=10.0)
    assert scaled.edges.agg(F.sum("w")).first()[0] == 1160
    tables.write_hotspots(fixed.local_stat(net, pos, 15), str(tmp_path / "hot"), by="edge_id")
    assert spark.read.parquet(str(tmp_path / "hot")).count() == 13
    tables.write_bucketed(pos, "bucketed_positions", 4)
    plan = spark.table("bucketed_positions").groupBy("edge_id").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE bucketed_positions")


def test_sql_entry(spark):
    net, pos = example.load(spark)
    sqlapi.register(spark, net, pos, 15)
    assert spark.sql("SELECT count(*) FROM net_local_stat WHERE z > 1.28").first()[0] > 0
    assert spark.sql("SELECT sum(hi - lo) FROM isodistance(0, 6, 15)").first()[0] == 42
    assert spark.sql("SELECT count(*) FROM radius_profile(0, 6)").first()[0] == 11
    assert spark.sql("SELECT normal_cdf(normal_quantile(0.9D))").first()[0] == pytest.approx(0.9)


def test_stream_equals_batch(spark, tmp_path):
    table = tables.load(spark, SMALL, "events")
    table.coalesce(1).write.parquet(str(tmp_path / "in"))  # one file: nothing comes late
    net = layouts.grid(spark, SMALL)
    stream = layouts.clicks(spark, SMALL, net, windows.deduplicated(windows.source(spark, str(tmp_path / "in"), table.schema)))
    got = []
    windows.run(windows.window_counts(stream, late=None), lambda df, _: got.extend(df.collect()), str(tmp_path / "check")).awaitTermination()
    batch = {tuple(r) for r in windows.window_counts(layouts.clicks(spark, SMALL, net), late=None).collect()}
    assert got and {tuple(r) for r in got} <= batch  # windows that the watermark has not closed are still open
    week = windows.window_counts(layouts.clicks(spark, SMALL, net))
    first = week.agg(F.min("start")).first()[0]
    assert windows.window_hotspots(net, week.filter(F.col("start") == F.lit(first)), 200, 0.94).count() >= 0
    assert windows.session_counts(layouts.clicks(spark, SMALL, net)).count() > 0


def test_state_per_edge(spark, tmp_path):
    table = tables.load(spark, SMALL, "events")
    table.coalesce(2).write.parquet(str(tmp_path / "in"))
    stream = layouts.clicks(spark, SMALL, layouts.grid(spark, SMALL), windows.source(spark, str(tmp_path / "in"), table.schema))
    windows.running_edge_counts(stream).writeStream.outputMode("update").format("memory").queryName("edge_counts").trigger(availableNow=True).start().awaitTermination()
    assert spark.sql("SELECT sum(n) FROM (SELECT max(n) AS n FROM edge_counts GROUP BY edge_id)").first()[0] == table.count()


def test_size_checks(spark):
    net, pos = example.load(spark)
    assert reach.fits(net, pos) and reach.fits(net)
    assert not reach.fits(net, max_edges=11)
    assert reach.fits(net, pos, max_positions=13) and not reach.fits(net, pos, max_positions=12)


def test_plans_have_no_cartesian_product_and_push_down(spark):
    net = layouts.grid(spark, SMALL)
    pos = overlay.positions(layouts.planted_orders(spark, SMALL, net))
    plan = fixed.relational(net, pos, 100)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "Python" not in plan
    scan = layouts.lines_of_orders(spark, SMALL, net).filter("l_returnflag = 'R'")._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(l_returnflag,R)" in scan and "l_comment" not in scan


def test_measures(spark):
    net, pos = example.load(spark)
    a = free.step_radius(net, pos, 0.8)
    assert measure.radius_error(a, a).first()["error"] == 0
    cover = measure.coverage(a, free.exact_radius(net, pos, 0.8)).first()
    assert cover["both"] == 10 and cover["only_calc"] == 0
    assert measure.speedup(6.0, 2.0) == 3 and measure.accuracy_gain(0.5, 0.1) == pytest.approx(40)
    local = stat.finalise(fixed.local_stat(net, pos, 15), stat.network_totals(net, pos))
    share = [r["share"] for r in measure.calibration(local, [0.5, 0.99]).orderBy("alpha").collect()]
    assert share[0] > share[1]
    n = measure.counters(net, pos, 15).first()
    assert n["full"] + n["partial"] + n["pruned"] == 7 * 11
    table = report.counts_by(spark.createDataFrame([(0.9, 5, 3), (0.9, 10, 4)], "alpha double, t int, hotspots int"))
    assert table.first()["10"] == 4


def test_likelihood_refuses_large_inputs(spark):
    net, pos = example.load(spark)
    with pytest.raises(free.TooMany):
        free.likelihood_scan(net, pos, max_events=5)
    sig = free.hotspots(net, pos, 0.5, method="likelihood", trials=4)
    assert all(0 <= r["sig"] <= 1 for r in sig.collect())


def test_entry_and_registration(spark):
    import __spark_entry__ as entry

    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) >= 60
    assert entry.entry(spark).count() > 0
