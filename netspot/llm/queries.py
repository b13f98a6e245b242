"""The operators applied to their whole tables with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netspot.llm import bpe, html_text, licenses, line_dedup, media, mixing, oracles, quality, secrets, simhash, token_counts
from netspot.llm.common import table


def vocabulary_file(name: str = "byte_bpe_multi_50k.tiktoken") -> tuple[str, str]:
    from netspot import _tokenizer_assets

    return _tokenizer_assets.path(name), _tokenizer_assets.PATTERN


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op2_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.read_media(media.store_media(table(spark, sf_dir, "documents")))


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.digest_columns(licenses.scan(table(spark, sf_dir, "documents")))


def op4_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest_columns(secrets.find_secrets(table(spark, sf_dir, "documents")))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    shared = bpe.share_vocabulary(spark, *vocabulary_file())
    return bpe.digest_tokens(bpe.encode_texts(table(spark, sf_dir, "documents"), shared), shared)


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed (lines), removed (their numbers, comma-joined), n_chars_kept, kept_sha256."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = line_dedup.drop_lines(docs, line_dedup.later_copies(docs))
    text = F.coalesce("kept", F.lit(""))
    return out.select(
        F.col("doc.doc_id").alias("doc_id"), F.size(F.split(F.coalesce("doc.text", F.lit("")), "\n")).cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_removed"),
        F.coalesce(F.array_join("gone", ","), F.lit("")).alias("removed"), F.length(text).cast("long").alias("n_chars_kept"), F.sha2(text, 256).alias("kept_sha256"),
    )


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"), count="documents")


def op9_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), *vocabulary_file())


QUERIES = {f.__name__: f for f in (op1_mix_sources, op2_media_columns, op3_license_scan, op4_simhash_near_dedup, op5_secret_scan, op6_byte_bpe, op7_line_dedup, op8_quality_rules, op9_html_extraction, op10_token_counts)}
ORACLE_SQL: dict[str, str] = {"op1_mix_sources": oracles.OP1, "op7_line_dedup": oracles.OP7, "op8_quality_rules": oracles.OP8}
