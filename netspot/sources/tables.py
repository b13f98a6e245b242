"""Tables in and results out; paths are only touched by Spark's readers and writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netspot.model import EDGES, Network, check_network

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def network_of(edges: DataFrame, locations: DataFrame | None = None) -> Network:
    """A network from edges (edge_id, p, q, w); locations are their ends unless given."""
    return Network(locations if locations is not None else edges.select(F.explode(F.array("p", "q")).alias("loc_id")).distinct(), edges)


def read_network(spark: SparkSession, path: str, fmt: str = "parquet", unit_scale: float = 1.0) -> Network:
    """Edge lists as Parquet, ORC, CSV (with a header) or JSON lines; lengths are multiplied by unit_scale and rounded once."""
    kind = EDGES if unit_scale == 1.0 else EDGES.replace("w long", "w double")
    reader = spark.read.schema(kind) if fmt in ("csv", "json") else spark.read
    rows = reader.option("header", True).format(fmt).load(path)
    w = F.col("w") if unit_scale == 1.0 else F.greatest(F.round(F.col("w") * unit_scale), F.lit(1)).cast("long")
    return check_network(network_of(rows.select("edge_id", "p", "q", w.cast("long").alias("w"))))


def write_network(net: Network, path: str, fmt: str = "parquet") -> None:
    writer = net.edges.select("edge_id", "p", "q", "w").write.mode("overwrite").format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(path)


def write_hotspots(df: DataFrame, path: str, by: str | None = None, fmt: str = "parquet") -> None:
    writer = df.write.mode("overwrite").format(fmt)
    (writer.partitionBy(by) if by else writer).save(path)


def write_bucketed(df: DataFrame, table: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by edge: profiles and joins by edge then need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, "edge_id").sortBy("edge_id").saveAsTable(table)


def consume(df: DataFrame) -> None:
    """Computes everything and keeps nothing; for timing."""
    df.write.format("noop").mode("overwrite").save()
