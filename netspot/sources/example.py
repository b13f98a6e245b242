"""A small network of eleven locations and thirteen events whose statistics are known by hand."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from netspot.model import EDGES, Network
from netspot.operators.overlay import positions

#: Edges as first end, second end, length; events as name, edge, offset from the first end.
LOCATIONS = "ABCDFGHJRSZ"
LINES = (("J", "S", 7), ("F", "J", 3), ("F", "Z", 4), ("F", "H", 8), ("S", "R", 4), ("R", "G", 4), ("H", "G", 10), ("D", "G", 8), ("B", "H", 18), ("A", "D", 28), ("Z", "C", 12), ("B", "C", 10))
MARKS = (("d", 0, 1), ("b", 0, 3), ("a", 0, 6), ("m", 3, 6), ("f", 6, 7), ("q", 6, 9), ("w", 7, 3), ("h", 7, 4), ("g", 7, 6), ("o", 8, 10), ("j", 9, 16), ("i", 9, 20), ("p", 11, 5))


def network(spark: SparkSession) -> Network:
    number = {c: i for i, c in enumerate(LOCATIONS)}
    edges = spark.createDataFrame([(i, number[a], number[b], w) for i, (a, b, w) in enumerate(LINES)], EDGES)
    return Network(spark.createDataFrame([(i,) for i in range(len(LOCATIONS))], "loc_id long"), edges)


def events(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(name, e, o) for name, e, o in MARKS], "name string, edge_id long, offset long")


def load(spark: SparkSession) -> tuple[Network, DataFrame]:
    return network(spark), positions(events(spark))
