"""Distributed numbering, running totals and checkpoints."""

from __future__ import annotations

import tempfile

from pyspark.sql import Column, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.classic.dataframe import DataFrame


def ready_checkpoints(spark: SparkSession) -> None:
    """Takes the shared folder that the cluster names in spark.checkpoint.dir. Only on one machine a temporary folder will do."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not sc.master.startswith("local"):
            raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))


def cut(df: DataFrame) -> DataFrame:
    """Writes the rows to the shared checkpoint folder and forgets how they came about."""
    spark = df.sparkSession
    ready_checkpoints(spark)
    out = df.checkpoint()
    done = out._jdf.queryExecution()
    if done.optimizedPlan().stats().sizeInBytes().bit_length() > 60:
        # the guessed size of joins of joins grows in digits with every round of a loop, until planning takes all the time; start afresh
        out = DataFrame(spark._jsparkSession.internalCreateDataFrame(done.toRdd(), out._jdf.schema(), False), spark)
    out._netspot_cut = True
    return out


def once(df: DataFrame) -> DataFrame:
    """For what is read several times: writes it to the checkpoint folder unless it comes from there."""
    return df if getattr(df, "_netspot_cut", False) else cut(df)


def numbered(df: DataFrame, *keys: str, name: str) -> DataFrame:
    """Adds ``name``: 0, 1, 2, ... in the order of the keys. Sorted in ranges; only a count per range meets in one place."""
    placed = cut(df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_id", F.monotonically_increasing_id()))
    part = F.shiftright("_id", 33)
    sizes = placed.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_n"))
    first = sizes.select("_part", (F.sum("_n").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, 0)) - F.col("_n")).alias("_first"))
    return placed.join(F.broadcast(first), part == F.col("_part")).withColumn(name, F.col("_first") + F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))).drop("_id", "_part", "_first")


def running_total(df: DataFrame, key: str, value: str, name: str, block: int = 4096) -> DataFrame:
    """Adds ``name``: the sum of ``value`` over all rows with a smaller ``key`` (a dense number); block sums first, then within blocks."""
    b = F.floor(F.col(key) / block)
    sums = df.groupBy(b.alias("_b")).agg(F.sum(value).alias("_s"))
    before = sums.select("_b", (F.sum("_s").over(W.orderBy("_b").rowsBetween(W.unboundedPreceding, 0)) - F.col("_s")).alias("_before"))
    inner = F.sum(value).over(W.partitionBy("_block").orderBy(key).rowsBetween(W.unboundedPreceding, 0)) - F.col(value)
    return df.withColumn("_block", b).withColumn("_inner", inner).join(before, F.col("_block") == F.col("_b")).withColumn(name, F.col("_before") + F.col("_inner")).drop("_block", "_inner", "_b", "_before")


def hash_part(key: Column, k: int) -> Column:
    """The k-th group of eight hexadecimal digits of md5 of the key, as a number; the same in DuckDB."""
    return F.conv(F.substring(F.md5(key.cast("string")), 8 * k - 7, 8), 16, 10).cast("long")
