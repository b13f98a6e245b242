"""Pairs of edges within reach and their categories: a whole edge counted at once, or position by position."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.model import Network


def candidates(net: Network, reach: DataFrame, edges: DataFrame | None = None) -> DataFrame:
    """(e, f, dpp, dpq, dqp, dqq): the edges f with an end reached from an end of e, and the end distances (null: out of reach).

    ``edges``: the edges with events; others need not be asked. Edges out of reach never come up."""
    asked = net.edges if edges is None else net.edges.join(edges.select(F.col("edge_id").alias("_k")).distinct(), F.col("edge_id") == F.col("_k"), "left_semi")
    ends = asked.select(F.col("edge_id").alias("e"), F.explode(F.array(F.struct(F.col("p").alias("end"), F.lit("p").alias("from")), F.struct(F.col("q").alias("end"), F.lit("q").alias("from")))).alias("x"))
    inc = net.incidence().select(F.col("loc_id").alias("_l"), F.col("edge_id").alias("f"), "side")
    met = ends.join(reach, F.col("x.end") == F.col("src")).join(inc, F.col("loc") == F.col("_l")).filter("e <> f")
    way = lambda a, b: F.min(F.when((F.col("x.from") == a) & (F.col("side") == b), F.col("d"))).alias(f"d{a}{b}")
    return met.groupBy("e", "f").agg(*[way(a, b) for a in "pq" for b in "pq"])


def with_bounds(cand: DataFrame, net: Network, counts: DataFrame) -> DataFrame:
    """Adds both lengths, the number of events on f, and the least and the largest distance that events can have."""
    e = net.edges.select(F.col("edge_id").alias("_e"), F.col("w").alias("w_e"))
    f = net.edges.select(F.col("edge_id").alias("_f"), F.col("w").alias("w_f")).join(counts.select(F.col("edge_id").alias("_c"), F.col("n").alias("n_f")), F.col("_f") == F.col("_c"))
    out = cand.join(e, F.col("e") == F.col("_e")).join(f, F.col("f") == F.col("_f")).drop("_e", "_f", "_c")
    return out.withColumn("d_min", F.least("dpp", "dpq", "dqp", "dqq")).withColumn("d_max", F.col("d_min") + F.col("w_e") + F.col("w_f"))


def categorise(bounded: DataFrame, t: int) -> DataFrame:
    """Adds cat: 1 wholly within reach, 2 out of reach, 3 to be looked at position by position."""
    return bounded.withColumn("cat", F.when(F.col("d_max") <= t, 1).when(F.col("d_min") > t, 2).otherwise(3))


def remaining_reach(low: Column, back: Column, over_p: Column, over_q: Column, t: int) -> Column:
    """What is left of t at an end of f; negative where the end is out of reach."""
    return F.coalesce(F.lit(t) - F.least(low + over_p, back + over_q), F.lit(-1))
