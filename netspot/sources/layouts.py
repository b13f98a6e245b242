"""Networks and event layouts derived from the given tables by rules that Spark and DuckDB evaluate alike."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.common import hash_part, numbered, running_total
from netspot.model import Network
from netspot.operators.overlay import attach
from netspot.sources.tables import load


def _weight(a, b):
    return F.floor(F.abs(a - b)).cast("long") % 121 + 40


def _edges_between(ends: DataFrame, values: DataFrame) -> DataFrame:
    """ends(.., p, q) with lengths from the values (id, v) of their ends."""
    a = values.select(F.col("id").alias("_a"), F.col("v").alias("_va"))
    b = values.select(F.col("id").alias("_b"), F.col("v").alias("_vb"))
    return ends.join(a, F.col("p") == F.col("_a")).join(b, F.col("q") == F.col("_b")).withColumn("w", _weight(F.col("_va"), F.col("_vb"))).drop("_a", "_b", "_va", "_vb")


def grid(spark: SparkSession, sf_dir: str, limit: int | None = None) -> Network:
    """Customers as a square grid of streets (with ``limit``: those with smaller keys only); edges are numbered in the order of
    their ends, which needs no sort, as the number of edges before a location is known."""
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.col("c_acctbal").alias("v"))
    if limit is not None:
        c = c.filter(F.col("id") < limit)
    n = c.count()
    s = max(1, math.isqrt(n - 1) + 1) if n else 1
    u = F.col("id")
    has_right, has_down = (u % s < s - 1) & (u + 1 < n), u + s < n
    before = u - F.floor(u / s) + F.least(u, F.lit(max(n - s, 0)))
    right = c.filter(has_right).select(before.cast("long").alias("edge_id"), u.cast("long").alias("p"), (u + 1).cast("long").alias("q"))
    down = c.filter(has_down).select((before + has_right.cast("int")).cast("long").alias("edge_id"), u.cast("long").alias("p"), (u + s).cast("long").alias("q"))
    edges = _edges_between(right.unionByName(down), c).select("edge_id", "p", "q", "w")
    return Network(c.select(u.cast("long").alias("loc_id")), edges)


def ring(spark: SparkSession, sf_dir: str) -> Network:
    """Suppliers as a loop with chords from every fifth."""
    s = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("id"), F.col("s_acctbal").alias("v"))
    n = s.count()
    ends = s.select("id", F.pmod(F.col("id") + 1, F.lit(n)).alias("o")).unionByName(s.filter("id % 5 = 0").select("id", F.pmod(F.col("id") + 4, F.lit(n)).alias("o")))
    ends = ends.filter("id <> o").select(F.least("id", "o").alias("p"), F.greatest("id", "o").alias("q")).distinct()
    return Network(s.select(F.col("id").alias("loc_id")), numbered(_edges_between(ends, s), "p", "q", name="edge_id").select("edge_id", "p", "q", "w"))


def chains(spark: SparkSession, sf_dir: str) -> Network:
    """Suppliers of each nation in a row: a forest of several components."""
    s = load(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("long").alias("id"), F.col("s_acctbal").alias("v"), "s_nationkey")
    ends = s.withColumn("q", F.lead("id").over(W.partitionBy("s_nationkey").orderBy("id"))).filter("q is not null").select(F.col("id").alias("p"), "q")
    return Network(s.select(F.col("id").alias("loc_id")), numbered(_edges_between(ends, s), "p", "q", name="edge_id").select("edge_id", "p", "q", "w"))


def neighbours(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 4_096) -> Network:
    """Each embedding with its k nearest; an irregular network. Every vector is a query against all rows: both are dealt to blocks, a task
    compares two blocks, and only the k nearest of each vector leave it."""
    v = load(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("x"))
    sides = max(1, -(-v.count() // block))
    mine = F.pmod(F.xxhash64("id"), F.lit(sides)).cast("int")
    others = F.explode(F.sequence(F.lit(0), F.lit(sides - 1)))
    asked = v.select(mine.alias("qb"), others.alias("rb"), F.lit(True).alias("query"), "id", "x")
    given = v.select(others.alias("qb"), mine.alias("rb"), F.lit(False).alias("query"), "id", "x")

    def nearest(pdf: pd.DataFrame) -> pd.DataFrame:
        q, r = (pdf[pdf["query"] == side].sort_values("id") for side in (True, False))
        if not len(q) or not len(r):
            return pd.DataFrame({"a": [], "d": [], "id": []})
        out = []
        data, ids = np.stack(r.x.to_numpy()).astype(float), r.id.to_numpy()
        for at in range(0, len(q), 256):
            some = np.stack(q.x.iloc[at : at + 256].to_numpy()).astype(float)
            d = np.sqrt(((some[:, None, :] - data[None, :, :]) ** 2).sum(axis=2))
            d[q.id.to_numpy()[at : at + 256, None] == ids[None, :]] = np.inf
            top = np.argsort(d, axis=1, kind="stable")[:, :k]
            out.append(pd.DataFrame({"a": np.repeat(q.id.to_numpy()[at : at + 256], top.shape[1]), "d": np.take_along_axis(d, top, axis=1).ravel(), "id": ids[top].ravel()}))
        found = pd.concat(out)
        return found[np.isfinite(found.d)]

    near = asked.unionByName(given).groupBy("qb", "rb").applyInPandas(nearest, "a long, d double, id long")
    best = near.groupBy("a").agg(F.slice(F.sort_array(F.collect_list(F.struct("d", "id"))), 1, k).alias("n")).select("a", F.explode("n").alias("n"))
    ends = best.groupBy(F.least("a", "n.id").alias("p"), F.greatest("a", "n.id").alias("q")).agg((F.floor(F.min("n.d") * 1000).cast("long") + 1).alias("w"))
    return Network(v.select(F.col("id").alias("loc_id")), numbered(ends, "p", "q", name="edge_id").select("edge_id", "p", "q", "w"))


def place_along(net: Network, events: DataFrame, key: str) -> DataFrame:
    """Puts events at ``key`` modulo the whole length, edges laid end to end in the order of their numbers.

    A range join by stretches of equal length: each edge is filed under the stretches it touches, each event under one."""
    lined = running_total(net.edges, "edge_id", "w", "lo").withColumn("hi", F.col("lo") + F.col("w"))
    total, count = net.edges.agg(F.coalesce(F.sum("w"), F.lit(0)), F.count(F.lit(1))).first()
    width = max(1, int(total) // max(1, int(count)))
    filed = lined.select("edge_id", "lo", "hi", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor((F.col("hi") - 1) / width))).alias("_stretch"))
    at = events.withColumn("_g", F.pmod(F.col(key), F.lit(max(1, int(total)))).cast("long"))
    at = at.withColumn("_s", F.floor(F.col("_g") / width))
    on = at.join(filed, (F.col("_s") == F.col("_stretch")) & (F.col("_g") >= F.col("lo")) & (F.col("_g") < F.col("hi")))
    return on.withColumn("offset", F.col("_g") - F.col("lo")).drop("_g", "_s", "_stretch", "lo", "hi", key)


def sample(events: DataFrame, id_col: str, percent: int) -> DataFrame:
    """The same percent of the events in every run."""
    return events.filter(hash_part(F.col(id_col), 3) % 100 < percent)


def uniform_orders(spark: SparkSession, sf_dir: str, net: Network) -> DataFrame:
    """Orders at random all over the network."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("event_id"))
    return place_along(net, o.withColumn("_h", hash_part(F.col("event_id"), 1)), "_h").select("event_id", "edge_id", "offset")


def planted_orders(spark: SparkSession, sf_dir: str, net: Network, centres: int = 20, rings: int = 1) -> DataFrame:
    """Orders at random, but one in ten beside one of a few centres; with more rings they walk on from there."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("event_id"))
    n = net.locations.count()
    h = lambda k: hash_part(F.col("event_id"), k)
    rest = place_along(net, o.filter("event_id % 10 <> 0").withColumn("_h", h(1)), "_h").select("event_id", "edge_id", "offset")
    at = o.filter("event_id % 10 = 0").withColumn("loc_id", (h(1) % centres) * (n // centres) + n // (2 * centres)).withColumn("pick", h(3)).withColumn("shift", h(2))
    for r in range(1, rings):
        step = attach(at, net).join(net.edges.select(F.col("edge_id").alias("_e"), "p", "q"), F.col("edge_id") == F.col("_e"))
        ends = step.select(F.col("event_id").alias("_i"), F.when(h(1) % 2 == r % 2, F.col("p")).otherwise(F.col("q")).alias("_to"))
        at = at.join(ends, F.col("event_id") == F.col("_i")).withColumn("loc_id", F.col("_to")).drop("_i", "_to")
    return rest.unionByName(attach(at, net).select("event_id", "edge_id", "offset"))


def planted_edges(net: Network, centres: int = 20) -> DataFrame:
    """The edges at the centres."""
    n = net.locations.count()
    hubs = net.edges.sparkSession.range(centres).select((F.col("id") * (n // centres) + n // (2 * centres)).alias("_l"))
    return net.incidence().join(hubs, F.col("loc_id") == F.col("_l"), "left_semi").select("edge_id").distinct()


def lines_of_orders(spark: SparkSession, sf_dir: str, net: Network, limit: int | None = None) -> DataFrame:
    """Line items at their customer's location; many at one place. There is no key, so no event_id."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_shipdate")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    at = li.join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    loc = F.col("o_custkey") if limit is None else F.col("o_custkey") % limit
    at = at.select("l_orderkey", "l_partkey", "l_returnflag", "l_shipdate", loc.cast("long").alias("loc_id"), F.col("l_suppkey").alias("pick"), (31 * F.col("l_partkey") + 17 * F.col("l_linenumber") + F.col("l_orderkey")).alias("shift"))
    return attach(at, net)


def clicks(spark: SparkSession, sf_dir: str, net: Network, events: DataFrame | None = None) -> DataFrame:
    """The event table, time-stamped, at places by user; also for a stream of it."""
    e = load(spark, sf_dir, "events") if events is None else events
    at = e.withColumn("loc_id", (F.col("user_id") * 10).cast("long")).withColumn("pick", F.col("event_id")).withColumn("shift", hash_part(F.col("event_id"), 1))
    return attach(at, net)


def small_customers(spark: SparkSession, sf_dir: str, net: Network) -> DataFrame:
    """All customers, a fifth of them crowded on four edges; on the suppliers' ring few enough for exhaustive methods."""
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("event_id"))
    h = lambda k: hash_part(F.col("event_id"), k)
    n = net.edges.count()
    rest = place_along(net, c.filter("event_id % 5 <> 0").withColumn("_h", h(1)), "_h").select("event_id", "edge_id", "offset")
    e = net.edges.select(F.col("edge_id").alias("_e"), "w")
    hot = c.filter("event_id % 5 = 0").withColumn("edge_id", (h(1) % 4) * (n // 4)).join(e, F.col("edge_id") == F.col("_e"))
    return rest.unionByName(hot.select("event_id", "edge_id", (h(2) % (F.col("w") + 1)).alias("offset")))


def documents_on(spark: SparkSession, sf_dir: str, net: Network) -> DataFrame:
    """Documents as marked events on any network: doc_id, toxic, quality."""
    d = load(spark, sf_dir, "documents").select("doc_id")
    marks = load(spark, sf_dir, "labels").select(F.col("doc_id").alias("_d"), "toxic", "quality")
    n = net.locations.count()
    at = d.join(marks, F.col("doc_id") == F.col("_d"), "left").drop("_d")
    at = at.withColumn("loc_id", F.col("doc_id") % n).withColumn("pick", hash_part(F.col("doc_id"), 3)).withColumn("shift", hash_part(F.col("doc_id"), 1))
    return attach(at, net)
