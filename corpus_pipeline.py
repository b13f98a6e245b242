"""A training corpus in five stages. Each takes (spark, docs, sf_dir); its result is written as Parquet and reread."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from netspot.llm import bpe, line_dedup, mixing, quality, similar
from netspot.llm.common import ready_checkpoints, table
from netspot.llm.queries import vocabulary_file
from netspot.shipping import ship


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the rules, without lines that more than ten texts of their source have. Copies of a text count as one, and from
    50 words a line is left alone: later stages keep one of each, while by documents a text with eleven copies would be lost."""
    return quality.apply_rules(docs, count="texts", long_line=line_dedup.MIN_WORDS)


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without later copies of repeated line runs; those of which nothing is left go."""
    return line_dedup.dedup_lines(docs)


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, similarity from 0.8): the one with the smallest id."""
    ship(spark)
    return similar.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mixing.sample_mix(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' columns, their token ids, their number, and whether decoding gives the text back."""
    ship(spark)
    vocabulary = bpe.share_vocabulary(spark, *vocabulary_file())
    return bpe.encode_rows(docs, vocabulary)


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup_stage),
    ("simhash_near_dedup", simhash_near_dedup),
    ("mix_sources", mix_sources),
    ("byte_bpe", encode_tokens),
]

#: Components of similar documents, their hash and byte-level merges have no form in SQL; the tests compare with brute force.
ORACLE_SQL = None


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder, whatever store it is in."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage returns goes through Parquet in the shared checkpoint folder, and goes itself once the
    next one is written. The last one's stays: it is the result."""
    ready_checkpoints(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{i}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if i:
            remove(spark, before)
        before = path
    return docs
