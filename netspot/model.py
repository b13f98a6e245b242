"""What the methods work on: a network of locations and edges, and point events at whole offsets along edges.

Distances are whole units, so every test of "within t" is exact in every engine. Events at one place have the same
statistics; they are folded into *positions* (edge, offset, number of events) before anything else, which bounds
the rows of an edge by its length plus one, however many events there are.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

EDGES = "edge_id long, p long, q long, w long"
POSITIONS = "edge_id long, offset long, mult long"
LOCAL = "edge_id long, offset long, mult long, n long, len long"


class BadInput(ValueError):
    """The network or the events break a rule of the model."""


@dataclass(frozen=True)
class Network:
    """Undirected weighted network; each edge once with p < q or any fixed direction. Parallel edges are allowed."""

    locations: DataFrame
    edges: DataFrame

    def incidence(self) -> DataFrame:
        """Both directions: loc_id, edge_id, side ('p' or 'q'), other, w."""
        e = self.edges
        one = e.select(F.col("p").alias("loc_id"), "edge_id", F.lit("p").alias("side"), F.col("q").alias("other"), "w")
        return one.unionByName(e.select(F.col("q").alias("loc_id"), "edge_id", F.lit("q").alias("side"), F.col("p").alias("other"), "w"))

    def only(self, keep: DataFrame) -> Network:
        """The part of the network on the locations of ``keep(loc_id)``."""
        ids = keep.select(F.col("loc_id").alias("_k"))
        e = self.edges.join(ids, F.col("p") == F.col("_k"), "left_semi").join(ids, F.col("q") == F.col("_k"), "left_semi")
        return Network(self.locations.join(ids, F.col("loc_id") == F.col("_k"), "left_semi"), e)


def check_network(net: Network) -> Network:
    """Raises BadInput for null fields, lengths below one, loops, repeated edge ids or unknown ends. One aggregation; a network that
    passed is not looked at again."""
    if getattr(net, "_passed", False):
        return net
    rows = net.edges.select(F.explode(F.array(F.struct(F.col("p").alias("end"), F.lit(1).alias("one")), F.struct(F.col("q").alias("end"), F.lit(0).alias("one")))).alias("x"), "edge_id", (F.coalesce(F.col("w") > 0, F.lit(False)) & F.coalesce(F.col("p") != F.col("q"), F.lit(False)) & F.col("edge_id").isNotNull()).alias("good"))
    known = net.locations.select(F.col("loc_id").alias("_l"), F.lit(1).alias("_known"))
    rows = rows.join(known, F.col("x.end") == F.col("_l"), "left")
    found = rows.groupBy("edge_id").agg(F.sum("x.one").alias("times"), F.min("good").alias("good"), F.count("_known").alias("ends"))
    bad, again, lost = found.agg(F.max((~F.col("good")).cast("int")), F.max((F.col("times") > 1).cast("int")), F.max((F.col("ends") < 2 * F.col("times")).cast("int"))).first()
    if bad:
        raise BadInput("an edge has a null field, no length, or both ends at one location")
    if again:
        raise BadInput("an edge id repeats")
    if lost:
        raise BadInput("an edge ends at an unknown location")
    object.__setattr__(net, "_passed", True)
    return net


def check_events(net: Network, events: DataFrame) -> DataFrame:
    """Raises BadInput for events on unknown edges or off their edge. Events that passed with this network are not looked at again."""
    if getattr(events, "_passed", None) is net:
        return events
    e = net.edges.select(F.col("edge_id").alias("_e"), F.col("w").alias("_w"))
    on = events.select("edge_id", "offset").join(e, F.col("edge_id") == F.col("_e"), "left")
    if on.filter("edge_id is null or _w is null or offset is null or offset < 0 or offset > _w").limit(1).count():
        raise BadInput("an event is on no known edge, or beyond its ends")
    events._passed = net
    return events
