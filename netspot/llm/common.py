"""Small helpers shared by the operators of this subpackage."""

from __future__ import annotations

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netspot import common as core_common
from netspot.shipping import ship

#: What separates words (space, tab, line feed, vertical tab, form feed, carriage return).
SPACES = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; only Spark's own readers touch the path."""
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def ready_checkpoints(spark: SparkSession) -> None:
    """The cluster names the shared folder in spark.checkpoint.dir; only on one machine (tests) a temporary one is taken where that is unset."""
    core_common.ready_checkpoints(spark)


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage: the rows are written to the shared checkpoint folder, so lost executors cost no recomputation."""
    return core_common.cut(df)


def words_of(text: Column) -> Column:
    """Words of a text as an array; none for null, empty or blank texts."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACES), lambda w: w != "")


def count_words(text: Column) -> Column:
    """Number of words, as long; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def texts_of(batch: pa.RecordBatch, column: str) -> list[str]:
    """Texts of a batch, null as empty."""
    return [x or "" for x in batch.column(column).to_pylist()]


ROW = "row struct<f:long,i:long>"
ROW_TYPE = pa.struct([("f", pa.int64()), ("i", pa.int64())])


def _plain_scan(docs: DataFrame) -> bool:
    """Whether the rows are those of files as they stand: a scan, and filters and columns on it."""
    todo = [docs._jdf.queryExecution().analyzed()]
    if not todo[0].deterministic():
        return False
    while todo:
        node = todo.pop()
        kids = node.children()
        if node.nodeName() not in ("Project", "Filter", "SubqueryAlias", "View") and kids.size():
            return False
        if not kids.size() and not node.nodeName().startswith("Relation") and node.nodeName() != "LogicalRelation":
            return False
        todo += [kids.apply(i) for i in range(kids.size())]
    return True


def settled(docs: DataFrame) -> DataFrame:
    """``docs`` in a form that :func:`row_key` numbers alike however often, and with however many tasks, it is read: a scan of Parquet files,
    or else a checkpoint, which is written here unless it is one."""
    known = getattr(docs, "_netspot_settled", None)
    if known is not None:
        return known
    if getattr(docs, "_netspot_keyed", None) is None:
        given, key = docs, None
        if _plain_scan(docs):
            try:
                at = docs.metadataColumn("_metadata")
                key = F.struct(F.xxhash64(at["file_path"]).alias("f"), at["row_index"].alias("i"))
                docs.select(key)  # only Parquet numbers its rows
            except AnalysisException:
                key = None
        if key is None:
            docs = docs if getattr(docs, "_netspot_cut", False) else cut(docs)
            key = F.struct(F.lit(0).cast("long").alias("f"), F.monotonically_increasing_id().alias("i"))
        docs._netspot_keyed = key
        given._netspot_settled = docs
    return docs


def row_key(docs: DataFrame) -> Column:
    """What tells the rows of a :func:`settled` table apart: its file and the place in it. File splits and lost executors don't change it."""
    return docs._netspot_keyed


def packed_rows(docs: DataFrame) -> DataFrame:
    """(doc, row): each row of a :func:`settled` table as one struct, so that no name can clash with what an operator adds, and its key."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), row_key(docs).alias("row"))


def unpacked(rows: DataFrame, columns: list[str], **changed: Column) -> DataFrame:
    """The columns of ``doc`` again, some of them changed."""
    return rows.select(*[changed.get(c, F.col("doc")[c]).alias(c) for c in columns])
