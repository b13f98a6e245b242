"""Reports on hotspots: rollups, rankings, set comparisons, overlaps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.model import Network
from netspot.operators import fixed


def with_nation(hot: DataFrame, net: Network, customer: DataFrame, nation: DataFrame) -> DataFrame:
    """Adds the nation (and region key) of the location at the edge's first end."""
    e = net.edges.select(F.col("edge_id").alias("_e"), F.col("p").alias("_p"))
    c = customer.select(F.col("c_custkey").alias("_c"), F.col("c_nationkey").alias("_n"))
    n = nation.select(F.col("n_nationkey").alias("_k"), F.col("n_name").alias("nation"), F.col("n_regionkey").alias("region"))
    return hot.join(e, F.col("edge_id") == F.col("_e")).join(c, F.col("_p") == F.col("_c")).join(F.broadcast(n), F.col("_n") == F.col("_k")).drop("_e", "_p", "_c", "_n", "_k")


def rollup(labelled: DataFrame, *levels: str) -> DataFrame:
    return labelled.rollup(*levels).agg(F.count(F.lit(1)).alias("positions"), F.sum("mult").alias("events"))


def cube(labelled: DataFrame, *levels: str) -> DataFrame:
    return labelled.cube(*levels).agg(F.count(F.lit(1)).alias("positions"), F.sum("mult").alias("events"))


def grouping_sets(labelled: DataFrame, sets: list[list[str]]) -> DataFrame:
    names = sorted({c for s in sets for c in s})
    labelled.createOrReplaceTempView("_labelled")
    text = ", ".join("(" + ", ".join(s) + ")" for s in sets)
    return labelled.sparkSession.sql(f"SELECT {', '.join(names)}, count(*) AS positions, sum(mult) AS events FROM _labelled GROUP BY GROUPING SETS ({text})")


def strongest(hot: DataFrame, k: int) -> DataFrame:
    """The k most significant positions."""
    return hot.orderBy(F.col("z").desc(), "edge_id", "offset").limit(k)


def strongest_per(hot: DataFrame, group: str, k: int) -> DataFrame:
    by = W.partitionBy(group).orderBy(F.col("z").desc(), "edge_id", "offset")
    return hot.withColumn("place", F.row_number().over(by)).filter(F.col("place") <= k)


def ranks(hot: DataFrame, group: str) -> DataFrame:
    """Ranks by number of events in reach, by all four conventions."""
    by = W.partitionBy(group).orderBy(F.col("n").desc())
    full = W.partitionBy(group).orderBy(F.col("n").desc(), "edge_id", "offset")
    return hot.select(group, "edge_id", "offset", "n", F.rank().over(by).alias("rank"), F.dense_rank().over(by).alias("dense_rank"), F.ntile(4).over(full).alias("quarter"))


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: rows in both, only in the first, only in the second, in either."""
    both, first, second, any_ = a.intersect(b), a.exceptAll(b), b.exceptAll(a), a.unionByName(b).distinct()
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(both, "both").crossJoin(count(first, "only_first")).crossJoin(count(second, "only_second")).crossJoin(count(any_, "either"))


def without_hotspot(events: DataFrame, hot: DataFrame) -> DataFrame:
    return events.join(hot.select("edge_id", "offset").distinct(), ["edge_id", "offset"], "left_anti")


def edges_with_hotspot(net: Network, hot: DataFrame) -> DataFrame:
    return net.edges.join(hot.select("edge_id").distinct(), "edge_id", "left_semi")


def overlap(net: Network, pos: DataFrame, first: tuple[int, int], second: tuple[int, int], t: int) -> DataFrame:
    """Parts of the network within t of both places: (edge_id, lo, hi)."""
    a = fixed.isodistance(net, pos, *first, t).select("edge_id", F.col("lo").alias("a_lo"), F.col("hi").alias("a_hi"))
    b = fixed.isodistance(net, pos, *second, t).select(F.col("edge_id").alias("_e"), F.col("lo").alias("b_lo"), F.col("hi").alias("b_hi"))
    met = a.join(b, (F.col("edge_id") == F.col("_e")) & (F.col("a_lo") < F.col("b_hi")) & (F.col("b_lo") < F.col("a_hi")))
    return met.select("edge_id", F.greatest("a_lo", "b_lo").alias("lo"), F.least("a_hi", "b_hi").alias("hi"))


def counts_by(alpha_by_t: DataFrame) -> DataFrame:
    """(alpha, t, hotspots) as a table with a column for each t."""
    ts = sorted(r["t"] for r in alpha_by_t.select("t").distinct().collect())  # a few parameters
    return alpha_by_t.groupBy("alpha").pivot("t", ts).agg(F.first("hotspots"))
