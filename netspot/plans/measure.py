"""Measures of cost and quality."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netspot.functions import kernels, stat
from netspot.model import Network
from netspot.operators import fixed, reach
from netspot.sources.tables import consume


def timed(make, warm_up: bool = True) -> float:
    """Seconds that computing ``make()`` takes, after one run that warms up."""
    if warm_up:
        consume(make())
    began = time.perf_counter()
    consume(make())
    return time.perf_counter() - began


def speedup(t_base: float, t_ours: float) -> float:
    return t_base / t_ours if t_ours > 0 else float("inf")


def accuracy_gain(error_base: float, error_ours: float) -> float:
    """Percentage points by which the radius error is smaller."""
    return 100 * (error_base - error_ours)


def radius_error(calc: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n (events that both call hotspots), error (mean of the relative difference of the radii), same (share without any)."""
    a = calc.select("edge_id", "offset", "mult", F.col("radius").alias("r"))
    b = truth.select(F.col("edge_id").alias("_e"), F.col("offset").alias("_o"), F.col("radius").alias("g"))
    big = F.greatest("r", "g")
    err = F.when(big > 0, F.abs(F.col("r") - F.col("g")) / big).otherwise(0.0)
    j = a.join(b, (F.col("edge_id") == F.col("_e")) & (F.col("offset") == F.col("_o")))
    return j.agg(F.coalesce(F.sum("mult"), F.lit(0)).alias("n"), (F.sum(err * F.col("mult")) / F.sum("mult")).alias("error"), (F.sum((F.col("r") == F.col("g")).cast("int") * F.col("mult")) / F.sum("mult")).alias("same"))


def coverage(calc: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: positions that only calc, only truth and both call hotspots."""
    a = calc.select("edge_id", "offset").distinct().withColumn("a", F.lit(1))
    b = truth.select("edge_id", "offset").distinct().withColumn("b", F.lit(1))
    j = a.join(b, ["edge_id", "offset"], "full")
    count = lambda c: F.coalesce(F.sum(F.when(c, 1)), F.lit(0)).alias
    return j.agg(count(F.col("b").isNull())("only_calc"), count(F.col("a").isNull())("only_truth"), count(F.col("a").isNotNull() & F.col("b").isNotNull())("both"))


def counters(net: Network, pos: DataFrame, t: int) -> DataFrame:
    """One row of what the edge-batched methods do: pairs covered whole, pairs looked at, pairs never made, probes, moves of the pointers, locations settled."""
    schema = "edge_id long, full long, partial long, probes long, moves long, settled long"

    def run(g: kernels.Graph, edges: np.ndarray) -> dict:
        rows = []
        for e in edges:
            c: dict[str, int] = {}
            kernels.edge_local(g, e, t, "edge_sweep", True, c)
            rows.append((int(g.edge_ids[e]), c["full"], c["partial"], c["probes"], c["moves"], c["settled"]))
        return dict(zip(("edge_id", "full", "partial", "probes", "moves", "settled"), (list(x) for x in zip(*rows, strict=True)), strict=True))

    rows = reach.over_edges(net, pos, run, schema, t)
    n = net.edges.count()
    sums = rows.agg(F.count(F.lit(1)).alias("edges"), *[F.sum(c).alias(c) for c in ("full", "partial", "probes", "moves", "settled")])
    return sums.withColumn("pruned", F.col("edges") * (n - 1) - F.col("full") - F.col("partial"))


def pair_counters(net: Network, pos: DataFrame, t: int) -> DataFrame:
    """(cat, pairs, events): pairs of edges by category and the events on them."""
    cats, _ = fixed.categorised_pairs(net, pos, t)
    return cats.groupBy("cat").agg(F.count(F.lit(1)).alias("pairs"), F.sum("n_f").alias("events"))


def calibration(finalised: DataFrame, alphas: list[float]) -> DataFrame:
    """(alpha, share): share of events called hotspots at each level; on a random layout it should be near 1 - alpha."""
    return by_alpha(finalised, alphas).select("alpha", (F.col("hotspots") / F.col("events")).alias("share"))


def by_alpha(finalised: DataFrame, alphas: list[float], *by: str) -> DataFrame:
    """(.. by, alpha, events, hotspots, mean_sig): one pass for all levels; the test comes last, so more levels cost next to nothing."""
    levels = finalised.sparkSession.createDataFrame([(a, stat.z_of(a)) for a in alphas], "alpha double, _z double")
    hot = F.coalesce(F.col("z") > F.col("_z"), F.lit(False))
    out = finalised.crossJoin(F.broadcast(levels)).groupBy(*by, "alpha")
    return out.agg(F.sum("mult").alias("events"), F.coalesce(F.sum(F.when(hot, F.col("mult"))), F.lit(0)).alias("hotspots"), (F.sum(F.when(hot, F.col("sig") * F.col("mult"))) / F.sum(F.when(hot, F.col("mult")))).alias("mean_sig"))


def recovery(hot: DataFrame, planted: DataFrame) -> DataFrame:
    """One row: planted edges, those with a hotspot, hotspot positions, those on planted edges, recall, precision."""
    p = planted.select(F.col("edge_id").alias("_p")).distinct()
    h = hot.select("edge_id", "offset").join(p, F.col("edge_id") == F.col("_p"), "left")
    found = h.agg(F.count(F.lit(1)).alias("hotspots"), F.count("_p").alias("on_planted"), F.countDistinct("_p").alias("found"))
    out = p.agg(F.count(F.lit(1)).alias("planted")).crossJoin(F.broadcast(found))
    return out.withColumn("recall", F.col("found") / F.col("planted")).withColumn("precision", F.when(F.col("hotspots") > 0, F.col("on_planted") / F.col("hotspots")))
