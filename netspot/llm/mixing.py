"""Mixing of sources to target weights by capped water-filling.

Every source has a size (its words) and a weight. The total is shared by weight; a source whose share
would exceed ``max_epochs`` times its size is clamped there and the excess goes to the others by weight,
until no share is too large. That fixpoint is a water level: sources sorted by cap over weight are clamped
up to a point and the level follows from two running sums, so no loop is needed.

Documents of a source are then repeated: everybody ``floor(target / size)`` times, and those whose seeded
hash lies under a threshold once more. The threshold is found in two passes (sums per hash bucket, then the
exact order inside the one bucket it falls into), so a source with a third of all rows is never in one task.

Nulls: a null text has size 0, a null source is a source of its own. An empty table gives an empty result.
Repeated rows share id and hash, so they are taken alike. Very long texts are one document. Extra columns of any name are kept by
:func:`sample_mix`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.llm.common import count_words, cut, packed_rows, row_key, settled, unpacked

BUCKET_DIGITS = 3  # hexadecimal digits of the hash that name a bucket
HASH_DIGITS = 15


def draw(seed: int, *parts: Column) -> Column:
    """Seeded hash of a row as hexadecimal text; the same in every run and engine."""
    return F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), *[p.cast("string") for p in parts])), 1, HASH_DIGITS)


def cycle_weights(sources: DataFrame, cycle=(1, 2, 3)) -> DataFrame:
    """Adds ``weight``: the cycle dealt over the sources by code point, null last. One row per source goes through."""
    place = F.row_number().over(W.orderBy(F.col("source").asc_nulls_last())) - 1
    return sources.withColumn("weight", F.element_at(F.array(*map(F.lit, cycle)), (place % len(cycle) + 1).cast("int")).cast("double"))


def water_fill(sources: DataFrame, max_epochs: float = 3.0) -> DataFrame:
    """sources(source, source_size, weight) -> the same with ``target``; one row per source, a window over these rows only."""
    cap = F.col("source_size") * F.lit(float(max_epochs))
    order = W.orderBy(F.col("_ratio").asc(), F.col("source").asc_nulls_last())
    everything = W.partitionBy(F.lit(0))
    out = (
        sources.withColumn("_cap", cap)
        .withColumn("_ratio", F.when(F.col("weight") > 0, F.col("_cap") / F.col("weight")).otherwise(F.lit(float("inf"))))
        .withColumn("_capped", F.sum("_cap").over(order.rowsBetween(W.unboundedPreceding, -1)))
        .withColumn("_open", F.sum("weight").over(order.rowsBetween(0, W.unboundedFollowing)))
        .withColumn("_level", F.when(F.col("_open") > 0, (F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce("_capped", F.lit(0.0))) / F.col("_open")))
        # right at the first source that it does not flood; from there on the candidates only fall
        .withColumn("_level", F.max(F.when(F.col("_level") <= F.col("_ratio"), F.col("_level"))).over(everything))
    )
    return out.select("source", "source_size", "weight", F.least(F.col("_cap"), F.col("weight") * F.coalesce("_level", F.lit(float("inf")))).alias("target"))


def mix(docs: DataFrame, weights: DataFrame | None = None, max_epochs: float = 3.0, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row per document: row (its place in the input), doc_id, source, size, source_size, target, copies, taken.

    ``weights(source, weight)`` sets the weights (a source without one weighs nothing, repeated ones add up); without it the cycle
    1, 2, 3 is dealt.
    Each source's taken words differ from its target by at most the size of a document at the threshold.
    """
    docs = settled(docs)
    rows = docs.select(
        row_key(docs).alias("row"), F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), count_words(F.col(text_col)).alias("size"), F.length(text_col).alias("n")
    ).withColumn("_hash", draw(seed, F.col("doc_id"), F.coalesce(F.col("n"), F.lit(-1)))).drop("n")
    rows = cut(rows.withColumn("_bucket", F.substring("_hash", 1, BUCKET_DIGITS)))  # the texts are read once
    buckets = rows.groupBy("source", "_bucket").agg(F.sum("size").alias("_words"))
    sizes = buckets.groupBy("source").agg(F.sum("_words").alias("source_size"))
    if weights is None:
        weighed = cycle_weights(sizes)
    else:
        w = weights.groupBy(F.col("source").alias("_s")).agg(F.sum(F.col("weight").cast("double")).alias("_w"))  # repeated sources: their sum
        weighed = sizes.join(w, F.col("source").eqNullSafe(F.col("_s")), "left").select("source", "source_size", F.greatest(F.coalesce("_w", F.lit(0.0)), F.lit(0.0)).alias("weight"))
    plan = (
        water_fill(weighed, max_epochs)
        .withColumn("_epochs", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
        .withColumn("_whole", F.floor("_epochs"))
        .withColumn("_need", F.round(F.col("target") - F.col("_whole") * F.col("source_size")).cast("long"))
        .drop("weight", "_epochs")
    )
    # words before each bucket of a source: at most 16^BUCKET_DIGITS rows a source
    before = F.sum("_words").over(W.partitionBy("source").orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1))
    edges = buckets.withColumn("_before", F.coalesce(before, F.lit(0))).withColumnRenamed("source", "_s")
    edges = (
        edges.join(plan.withColumnRenamed("source", "_p"), F.col("_s").eqNullSafe(F.col("_p")))
        .filter((F.col("_before") < F.col("_need")) & (F.col("_before") + F.col("_words") >= F.col("_need")))
        .select("_p", F.col("_bucket").alias("_edge"), (F.col("_need") - F.col("_before")).alias("_rest"))
        .withColumnRenamed("_p", "_q")
    )
    limits = plan.join(edges, F.col("source").eqNullSafe(F.col("_q")), "left").drop("_q").withColumnRenamed("source", "_p")
    limits = cut(limits)  # a row per source; read back, it has an exchange of its own, so that a hot source's rows are split
    rows = rows.join(limits, F.col("source").eqNullSafe(F.col("_p")), "left").drop("_p")
    # only the rows of the one bucket that holds the threshold are put in order
    inside = rows.filter(F.col("_bucket") == F.col("_edge"))
    ties = W.partitionBy("source").orderBy("_hash").rangeBetween(W.unboundedPreceding, W.currentRow)
    same = W.partitionBy("source", "_hash")
    inside = inside.withColumn("_upto", F.sum("size").over(ties)).withColumn("_same", F.sum("size").over(same))
    inside = inside.withColumn("_extra", F.when(2 * (F.col("_rest") - (F.col("_upto") - F.col("_same"))) >= F.col("_same"), 1).otherwise(0)).drop("_upto", "_same")
    outside = rows.filter(F.coalesce(F.col("_bucket") != F.col("_edge"), F.lit(True))).withColumn("_extra", F.coalesce((F.col("_bucket") < F.col("_edge")).cast("int"), F.lit(0)))
    both = outside.unionByName(inside)
    copies = F.coalesce(F.col("_whole") + F.col("_extra"), F.lit(0)).cast("long")
    return both.select(
        "row", "doc_id", "source", "size", F.coalesce("source_size", F.lit(0)).cast("long").alias("source_size"), F.coalesce("target", F.lit(0.0)).alias("target"), copies.alias("copies"), (F.col("size") * copies).alias("taken")
    )


def sample_mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: each row of ``docs``, all columns kept, as often as the mix takes it."""
    docs = settled(docs)
    plan = mix(docs, **options).filter(F.col("copies") > 0).select(F.col("row").alias("_row"), "copies")
    rows = packed_rows(docs)
    out = rows.join(plan, F.col("row") == F.col("_row")).select("doc", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"))
    return unpacked(out, docs.columns)
