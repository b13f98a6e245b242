"""The experiments: each returns rows of parameter, method, seconds and what was found.

    python -m netspot.plans.workloads /root/testdata/sf0.1 fixed_by_radius free_by_events
"""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netspot.common import cut
from netspot.functions import stat
from netspot.model import Network
from netspot.operators import fixed, free, overlay
from netspot.plans import measure
from netspot.sources import layouts
from netspot.sources.tables import load

RADII, LEVELS = (200, 400, 600, 800, 1000), (0.90, 0.92, 0.94, 0.96, 0.98)
T, ALPHA = 600, 0.94
FIXED = ("edge_sweep", "edge_batch", "neighbour_share")


def _timed(df: DataFrame) -> tuple[float, DataFrame]:
    began = time.perf_counter()
    out = cut(df)
    return round(time.perf_counter() - began, 2), out


def _network(net: Network) -> Network:
    return Network(cut(net.locations), cut(net.edges))


def _fixed(net: Network, pos: DataFrame, radius: int, method: str, **what) -> dict:
    seconds, hot = _timed(fixed.hotspots(net, pos, radius, ALPHA, method=method))
    return what | {"method": method, "seconds": seconds, "hotspots": hot.count()}


def fixed_by_radius(spark: SparkSession, sf_dir: str, methods=FIXED, layout: str = "planted", radii=RADII) -> list[dict]:
    """Runtime of the methods as the radius grows; layout: planted, uniform (random) or lines (dense, real)."""
    net = _network(layouts.grid(spark, sf_dir))
    make = {"planted": layouts.planted_orders, "uniform": layouts.uniform_orders, "lines": layouts.lines_of_orders}[layout]
    pos = cut(overlay.positions(make(spark, sf_dir, net)))
    return [_fixed(net, pos, t, m, layout=layout, t=t) for t in radii for m in methods]


def fixed_by_locations(spark: SparkSession, sf_dir: str, methods=FIXED, shares=(20, 40, 60, 80, 100)) -> list[dict]:
    """Runtime as the network grows; the events are laid on each part anew."""
    n = load(spark, sf_dir, "customer").count()
    out = []
    for s in shares:
        k = n * s // 100
        net = _network(layouts.grid(spark, sf_dir, k))
        pos = cut(overlay.positions(layouts.lines_of_orders(spark, sf_dir, net, k)))
        out += [_fixed(net, pos, T, m, locations=k) for m in methods]
    return out


def fixed_by_events(spark: SparkSession, sf_dir: str, methods=FIXED, shares=(20, 40, 60, 80, 100)) -> list[dict]:
    """Runtime as the events grow (the same sample in every run)."""
    net = _network(layouts.grid(spark, sf_dir))
    events = cut(layouts.planted_orders(spark, sf_dir, net))
    out = []
    for s in shares:
        some = layouts.sample(events, "event_id", s)
        pos = cut(overlay.positions(some))
        out += [_fixed(net, pos, T, m, events=some.count()) for m in methods]
    return out


def fixed_by_level(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Runtime and hotspots by level; the level only matters after everything is counted."""
    net = _network(layouts.grid(spark, sf_dir))
    pos = cut(overlay.positions(layouts.planted_orders(spark, sf_dir, net)))
    out = []
    for a in LEVELS:
        seconds, hot = _timed(fixed.hotspots(net, pos, T, a))
        out.append({"alpha": a, "seconds": seconds, "hotspots": hot.count()})
    return out


def _free(net: Network, pos: DataFrame, scan: bool, trials: int = 0, **what) -> list[dict]:
    exact_s, truth = _timed(free.exact_radius(net, pos, ALPHA))
    runs = {"step": lambda: free.step_radius(net, pos, ALPHA), "step_on_share": lambda: free.step_radius(net, pos, ALPHA, engine="neighbour_share")}
    if scan:
        runs["likelihood"] = lambda: free.likelihood_scan(net, pos, trials=trials, force=True)
    out = [what | {"method": "exact", "seconds": exact_s, "hotspots": truth.count(), "error": 0.0}]
    for name, make in runs.items():
        seconds, found = _timed(make())
        error = measure.radius_error(found, truth).first()
        out.append(what | {"method": name, "seconds": seconds, "hotspots": found.count(), "error": round(error["error"] or 0.0, 4), "equal": round(error["same"] or 0.0, 4)})
    return out


def free_by_events(spark: SparkSession, sf_dir: str, shares=(1, 3, 10), scan_up_to: int = 5000, trials: int = 0) -> list[dict]:
    """Runtime and radius error by number of events; the exhaustive scan only while it can end."""
    net = _network(layouts.grid(spark, sf_dir, 3000))
    events = cut(layouts.planted_orders(spark, sf_dir, net))
    out = []
    for s in shares:
        pos = cut(overlay.positions(layouts.sample(events, "event_id", s)))
        n = pos.agg(F.sum("mult")).first()[0]
        out += _free(net, pos, n <= scan_up_to, trials, events=n)
    return out


def free_by_locations(spark: SparkSession, sf_dir: str, sizes=(1000, 3000, 5000), share: int = 2, trials: int = 0) -> list[dict]:
    out = []
    for k in sizes:
        net = _network(layouts.grid(spark, sf_dir, k))
        pos = cut(overlay.positions(layouts.sample(layouts.planted_orders(spark, sf_dir, net), "event_id", share)))
        out += _free(net, pos, True, trials, locations=k)
    return out


def free_by_level(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Hotspots and mean radius by minimum level."""
    net = _network(layouts.grid(spark, sf_dir, 3000))
    pos = cut(overlay.positions(layouts.sample(layouts.planted_orders(spark, sf_dir, net), "event_id", 20)))
    out = []
    for a in LEVELS:
        seconds, found = _timed(free.step_radius(net, pos, a))
        row = found.agg(F.count(F.lit(1)), F.avg("radius")).first()
        out.append({"alpha_min": a, "seconds": seconds, "hotspots": row[0], "mean_radius": round(row[1] or 0, 1)})
    return out


def ablations(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Per event, per edge with searches, per edge in one sweep, and the sweep without the whole-edge rule; on every 16th edge."""
    net = _network(layouts.grid(spark, sf_dir))
    pos = cut(overlay.positions(layouts.planted_orders(spark, sf_dir, net)))
    part = cut(net.edges.filter(F.col("edge_id") % 16 == 0).select("edge_id"))
    out = []
    for name, options in {"event_traversal": {"method": "event_traversal"}, "edge_batch": {"method": "edge_batch"}, "edge_sweep": {}, "edge_sweep without categories": {"categories": False}, "neighbour_share": {"method": "neighbour_share"}}.items():
        seconds, found = _timed(fixed.local_stat(net, pos, T, targets=part, **options))
        out.append({"method": name, "seconds": seconds, "positions": found.count()})
    return out


def calibration(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Share of hotspots on a random layout, with and without the centre itself, against what the level promises."""
    net = _network(layouts.grid(spark, sf_dir))
    pos = cut(overlay.positions(layouts.uniform_orders(spark, sf_dir, net)))
    totals, out = stat.network_totals(net, pos), []
    for t in (100, 200, 600):
        for centre in ("include", "exclude"):
            for r in measure.calibration(stat.finalise(fixed.local_stat(net, pos, t, centre=centre), totals), [0.90, ALPHA]).collect():
                out.append({"t": t, "centre": centre, "alpha": r["alpha"], "share": round(r["share"], 4)})
    return out


ALL = {f.__name__: f for f in (fixed_by_radius, fixed_by_locations, fixed_by_events, fixed_by_level, free_by_events, free_by_locations, free_by_level, ablations, calibration)}


def main(sf_dir: str, *names: str) -> None:
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in names or ALL:
        for row in ALL[name](spark, sf_dir):
            print(name, *(f"{k}={v}" for k, v in row.items()), flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:])
