"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line.

The seconds are of whole computations, layouts included only where they are the query. Ratios to the re-created
baselines are in "ratios"; the baselines run on the inputs and sizes named in README.md.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def _layout(layouts, cut, overlay, spark, locations: int, percent: int):
    net = layouts.grid(spark, SF, locations)
    net = type(net)(cut(net.locations), cut(net.edges))
    return net, cut(overlay.positions(layouts.sample(layouts.planted_orders(spark, SF, net), "event_id", percent)))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from netspot.common import cut
    from netspot.operators import fixed, free, overlay
    from netspot.plans import measure
    from netspot.sources import layouts
    from netspot.sources.tables import consume

    seconds: dict[str, float] = {}

    def run(name: str, df) -> None:
        began = time.perf_counter()
        consume(df())
        seconds[name] = round(time.perf_counter() - began, 3)
        print(name, seconds[name], file=sys.stderr, flush=True)

    net = layouts.grid(spark, SF)
    net = type(net)(cut(net.locations), cut(net.edges))
    line = cut(overlay.positions(layouts.lines_of_orders(spark, SF, net)))
    planted = cut(overlay.positions(layouts.planted_orders(spark, SF, net)))
    run("warm_up", lambda: fixed.hotspots(net, planted, 100, 0.94))
    seconds.clear()
    run("positions_from_lineitem", lambda: overlay.positions(layouts.lines_of_orders(spark, SF, net)))
    for t in (200, 600, 1000):
        run(f"hotspots_sweep_t{t}", lambda t=t: fixed.hotspots(net, line, t, 0.94))
    run("hotspots_batch_t600", lambda: fixed.hotspots(net, line, 600, 0.94, method="edge_batch"))
    run("hotspots_share_near_t600", lambda: fixed.hotspots(net, line, 600, 0.94, method="neighbour_share_near"))
    run("hotspots_relational_t200", lambda: fixed.hotspots(net, planted, 200, 0.94, method="relational"))
    run("step_radius_planted", lambda: free.step_radius(net, planted, 0.94))
    # the baselines on the planted layout, ours on the same beside them
    run("planted_sweep_t600", lambda: fixed.hotspots(net, planted, 600, 0.94))
    run("planted_share_t600", lambda: fixed.hotspots(net, planted, 600, 0.94, method="neighbour_share"))
    run("planted_share_near_t600", lambda: fixed.hotspots(net, planted, 600, 0.94, method="neighbour_share_near"))
    # free radius on whole layouts of the published sizes: 3,000 locations and 15,000 events; 1,000 locations and 1,500 events for the scan
    middle, events = _layout(layouts, cut, overlay, spark, 3000, 10)
    run("middle_step", lambda: free.step_radius(middle, events, 0.94))
    run("middle_step_share", lambda: free.step_radius(middle, events, 0.94, engine="neighbour_share"))
    small, some = _layout(layouts, cut, overlay, spark, 1000, 1)
    run("small_step", lambda: free.step_radius(small, some, 0.94))
    run("small_exact", lambda: free.exact_radius(small, some, 0.94))
    run("small_likelihood_99_trials", lambda: free.likelihood_scan(small, some, 0.94, trials=99))
    ratio = lambda a, b: round(measure.speedup(seconds[a], seconds[b]), 2)
    error = lambda df: measure.radius_error(df, free.exact_radius(small, some, 0.94)).first()["error"]
    errors = {"step": round(error(free.step_radius(small, some, 0.94)), 4), "likelihood": round(error(free.likelihood_scan(small, some)), 4)}
    ratios = {
        "share_over_sweep": ratio("planted_share_t600", "planted_sweep_t600"),
        "share_near_over_sweep": ratio("planted_share_near_t600", "planted_sweep_t600"),
        "share_near_over_sweep_lines": ratio("hotspots_share_near_t600", "hotspots_sweep_t600"),
        "share_step_over_step": ratio("middle_step_share", "middle_step"),
        "batch_over_sweep": ratio("hotspots_batch_t600", "hotspots_sweep_t600"),
        "scan_over_step": ratio("small_likelihood_99_trials", "small_step"),
    }
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "ratios": ratios, "radius_errors": errors, "sf": SF}))


if __name__ == "__main__":
    main()
