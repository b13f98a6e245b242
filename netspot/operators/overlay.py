"""Events on the network: places, segments and the sorted profile of each edge."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.model import Network


def attach(events: DataFrame, net: Network) -> DataFrame:
    """Events given by location and two numbers (loc_id, pick, shift) get an edge and an offset:
    the pick-th incident edge modulo the location's degree, shifted along it modulo its length plus one."""
    by = W.partitionBy("loc_id")
    ends = net.incidence().select("loc_id", "edge_id", "w").withColumn("place", F.row_number().over(by.orderBy("edge_id")) - 1).withColumn("degree", F.count(F.lit(1)).over(by))
    fans = ends.groupBy(F.col("loc_id").alias("_l")).agg(F.max("degree").alias("_degree"))
    picked = events.join(fans, F.col("loc_id") == F.col("_l")).withColumn("_place", F.pmod(F.col("pick"), F.col("_degree"))).drop("_l", "_degree")
    ends = ends.select(F.col("loc_id").alias("_l"), "edge_id", "w", F.col("place").alias("_p"))
    out = picked.join(ends, (F.col("loc_id") == F.col("_l")) & (F.col("_place") == F.col("_p")))
    return out.withColumn("offset", F.pmod(F.col("shift"), F.col("w") + 1)).drop("_l", "_p", "_place", "pick", "shift", "loc_id", "w")


def positions(events: DataFrame) -> DataFrame:
    """Events at one place as one row with their number."""
    return events.groupBy("edge_id", "offset").agg(F.count(F.lit(1)).alias("mult"))


def expand(result: DataFrame, events: DataFrame) -> DataFrame:
    """A result by position, back at the events."""
    r = result.withColumnRenamed("edge_id", "_e").withColumnRenamed("offset", "_o")
    return events.join(r, (F.col("edge_id") == F.col("_e")) & (F.col("offset") == F.col("_o"))).drop("_e", "_o")


def segments(net: Network, pos: DataFrame) -> DataFrame:
    """Pieces of the edges between neighbouring places: edge_id, lo, hi, kind ('segment' next to an event, else 'edge')."""
    stops = pos.select("edge_id", "offset").unionByName(net.edges.select("edge_id", F.lit(0).cast("long").alias("offset"))).unionByName(net.edges.select("edge_id", F.col("w").alias("offset"))).distinct()
    has = pos.select(F.col("edge_id").alias("_e")).distinct()
    cutted = stops.withColumn("hi", F.lead("offset").over(W.partitionBy("edge_id").orderBy("offset"))).filter("hi is not null")
    return cutted.join(has, F.col("edge_id") == F.col("_e"), "left").select("edge_id", F.col("offset").alias("lo"), "hi", F.when(F.col("_e").isNull(), "edge").otherwise("segment").alias("kind"))


def edge_profile(net: Network, pos: DataFrame) -> DataFrame:
    """Edges with events: edge_id, w, n, offs and cum (events up to each offset)."""
    grouped = running_counts(pos).groupBy(F.col("edge_id").alias("_e")).agg(F.max("cum").alias("n"), F.sort_array(F.collect_list(F.struct("offset", "mult", "cum"))).alias("x"))
    columns = [F.col(f"x.{c}").alias(name) for c, name in (("offset", "offs"), ("mult", "mults"), ("cum", "cum"))]
    return net.edges.join(grouped, F.col("edge_id") == F.col("_e")).select("edge_id", "p", "q", "w", "n", *columns)


def running_counts(pos: DataFrame) -> DataFrame:
    """The profile as rows: events up to each offset of an edge."""
    return pos.withColumn("cum", F.sum("mult").over(W.partitionBy("edge_id").orderBy("offset").rowsBetween(W.unboundedPreceding, 0)))
