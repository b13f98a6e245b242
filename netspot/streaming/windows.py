"""Hotspots of an event stream: what streams is counts per position and window; the network's side is computed once."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from netspot.functions import stat
from netspot.model import Network
from netspot.operators import fixed


def source(spark: SparkSession, folder: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of a folder as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def _stamped(events: DataFrame, time_col: str, late: str | None) -> DataFrame:
    """With a watermark on a stream; times without a zone are taken in the session's."""
    if events.schema[time_col].dataType.typeName() != "timestamp":  # a cast would lose an earlier watermark
        events = events.withColumn(time_col, F.col(time_col).cast("timestamp"))
    return events.withWatermark(time_col, late) if late and events.isStreaming else events


def deduplicated(stream: DataFrame, id_col: str = "event_id", time_col: str = "ts", late: str = "1 day") -> DataFrame:
    return _stamped(stream, time_col, late).dropDuplicatesWithinWatermark([id_col])


def window_counts(events: DataFrame, time_col: str = "ts", width: str = "7 days", slide: str | None = None, late: str | None = "1 day") -> DataFrame:
    """(start, end, edge_id, offset, mult) by tumbling or sliding windows; mergeable counts are all the state there is."""
    events = _stamped(events, time_col, late)
    w = F.window(time_col, width, slide) if slide else F.window(time_col, width)
    return events.groupBy(w.alias("w"), "edge_id", "offset").agg(F.count(F.lit(1)).alias("mult")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "edge_id", "offset", "mult")


def session_counts(events: DataFrame, time_col: str = "ts", gap: str = "6 hours", late: str | None = "1 day") -> DataFrame:
    """(start, end, edge_id, mult) by sessions of an edge."""
    events = _stamped(events, time_col, late)
    return events.groupBy(F.session_window(time_col, gap).alias("w"), "edge_id").agg(F.count(F.lit(1)).alias("mult")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "edge_id", "mult")


def window_hotspots(net: Network, counts: DataFrame, t: int, alpha: float, method: str = "edge_sweep") -> DataFrame:
    """Hotspots of one closed window's counts (edge_id, offset, mult)."""
    pos = counts.groupBy("edge_id", "offset").agg(F.sum("mult").alias("mult"))
    return stat.hotspots(stat.finalise(fixed.local_stat(net, pos, t, method=method), stat.network_totals(net, pos)), alpha)


def run(stream_counts: DataFrame, each: Callable[[DataFrame, int], None], checkpoint: str, once: bool = True):
    """Starts the stream; ``each`` gets the counts of the windows that closed since the last trigger."""
    writer = stream_counts.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(each)
    return (writer.trigger(availableNow=True) if once else writer).start()


def running_edge_counts(events: DataFrame) -> DataFrame:
    """(edge_id, n): the events of an edge so far, whenever they change. State is one number per edge."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"edge_id": [key[0]], "n": [n]})

    return events.groupBy("edge_id").applyInPandasWithState(update, "edge_id long, n long", "n long", "update", "NoTimeout")


def into_table(frame: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Runs a stream to the end of what is there and returns its rows, which go through Parquet in ``folder``. Each batch has a folder of
    its own that a retry overwrites, so every row is there once."""
    spark, schema = frame.sparkSession, frame.schema

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")

    frame.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/log").foreachBatch(write).trigger(availableNow=True).start().awaitTermination()
    spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{folder}/rows/batch=-1")
    return spark.read.schema(schema).parquet(f"{folder}/rows").select(*schema.names)


def closed_hotspots(net: Network, stream_counts: DataFrame, folder: str, t: int, alpha: float) -> DataFrame:
    """Hotspots of each window of a stream of counts (start, end, edge_id, offset, mult), computed when the window has closed: start, then the
    columns of :func:`window_hotspots`. A batch closes few windows, and they are taken one by one."""
    spark = net.edges.sparkSession
    shape = window_hotspots(net, spark.createDataFrame([], "edge_id long, offset long, mult long"), t, alpha).schema

    def each(batch: DataFrame, number: int) -> None:
        batch.persist()
        for i, row in enumerate(batch.select("start").distinct().orderBy("start").collect()):
            hot = window_hotspots(net, batch.filter(F.col("start") == F.lit(row["start"])).select("edge_id", "offset", "mult"), t, alpha)
            hot.withColumn("start", F.lit(row["start"])).write.mode("overwrite").parquet(f"{folder}/rows/batch={number}/window={i}")
        batch.unpersist()

    run(stream_counts, each, f"{folder}/log").awaitTermination()
    schema = shape.add("start", "timestamp")
    spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{folder}/rows/batch=-1/window=0")
    return spark.read.schema(schema).parquet(f"{folder}/rows").select("start", *[c for c in schema.names if c != "start"])
