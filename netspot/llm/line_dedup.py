"""Repeated line runs by a suffix array over line ids; DataFrame functions only.

Documents are sequences of lines (trimmed; blank lines do not count). A run of lines of at least ``min_words``
words that already occurred (earlier in the order of document ids, then rows, then lines) is a later copy and
is deleted; the first occurrence stays.

A run is made of *least windows*: from each line the shortest stretch forwards, and backwards, that reaches
``min_words``. A line belongs to a run that occurred before exactly if it lies in such a window that occurred
before. So the suffix array has to tell suffixes apart only as deep as the longest least window.

It is built by distributed prefix doubling. Rank 0 of a position is the place of its line in the order of the
distinct lines that occur more than once; positions with other lines cannot be in a repeated run and go at
once. Rank k + 1 is the place of the pair (rank k here, rank k 2^k lines on) among all distinct pairs. Places
come from a range-partitioned sort of the *distinct* pairs, so one very frequent line is one row there. All
positions of one rank form an interval of the array whose common prefix has at least 2^k lines; a window of
length l lies in the interval given by the rank k at its start, the rank k at 2^k lines before its end, and l,
with k = floor(log2 l). Its first member is the first copy, the others are later copies. Documents without
longer windows leave the table after each round; each round is written to the checkpoint folder.

Null texts stay null and empty ones empty, and an empty table stays empty. Rows are told apart by file and place, so
repeated rows are copies of the first of them. Very long texts are more positions, spread by the sort like all others.
Extra columns of any name are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.llm.common import WORD, cut, packed_rows, row_key, settled, unpacked, words_of

MIN_WORDS = 50


def trimmed(line: Column) -> Column:
    return F.regexp_replace(line, r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")


def line_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, id, line, at, words, h1, h2): every line that is not blank; ``line`` counts all, ``at`` only these."""
    lines = F.transform(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n"), lambda x, i: F.struct(i.alias("line"), trimmed(x).alias("text")))
    full = F.filter(lines, lambda x: x["text"] != "")
    # the number is taken before the rows multiply
    docs = settled(docs)
    out = docs.select(row_key(docs).alias("row"), F.col(id_col).alias("id"), full.alias("full")).select("row", "id", F.posexplode("full").alias("at", "x"))
    text = F.col("x.text")
    return out.select("row", "id", F.col("x.line").alias("line"), "at", F.size(words_of(text)).alias("words"), F.xxhash64(text).alias("h1"), F.xxhash64(F.lit("second"), text).alias("h2"))


def ranked(keys: DataFrame, names: list[str]) -> DataFrame:
    """Distinct keys with ``rank``: their place in the order of the keys (increasing, not dense)."""
    return cut(keys.repartitionByRange(*names).sortWithinPartitions(*names).withColumn("rank", F.monotonically_increasing_id()))


def repeated_lines(lines: DataFrame) -> DataFrame:
    """(row, id, line, at, words, rank) of the lines that occur more than once."""
    distinct = lines.groupBy(F.col("h1").alias("k1"), F.col("h2").alias("k2")).agg(F.count(F.lit(1)).alias("n")).filter("n > 1").drop("n")
    places = ranked(distinct, ["k1", "k2"])
    return lines.join(places, (F.col("h1") == F.col("k1")) & (F.col("h2") == F.col("k2"))).select("row", "id", "line", "at", "words", "rank")


FEW = 3  # further lines that are tried first
PACK = 1 << 24  # a window is kept as first * PACK + length: arrays of numbers are made distinct by hashing


def packed(first: Column, length: Column) -> Column:
    return first.cast("long") * PACK + length


def stretches(repeated: DataFrame, min_words: int) -> DataFrame:
    """Per document the arrays of its repeated lines, in order, and the least windows among them."""
    docs = repeated.groupBy("row", "id").agg(F.sort_array(F.collect_list(F.struct("at", "line", "words", "rank"))).alias("x"))
    # written before use: otherwise the fields would be taken out of the structs anew for every single line
    docs = cut(docs.select("row", "id", F.col("x.at").alias("at"), F.col("x.line").alias("line"), F.col("x.words").alias("words"), F.col("x.rank").alias("rank")))
    n = F.size("at")

    def window(step: int, i: Column) -> Column:
        """The least window from i on (step 1) or up to i (step -1), or null: first a few lines are tried, and more only if need be."""

        def grow(lines: Column) -> Column:
            # (lines, words) so far; it stops once there are enough words, or where the lines are not neighbours
            def add(acc: Column, k: Column) -> Column:
                j = i + step * k
                joined = F.coalesce(F.get("at", j) == F.get("at", i) + step * k, F.lit(False))
                return F.when((acc["words"] >= min_words) | (acc["lines"] != k), acc).when(joined, F.struct((acc["lines"] + 1).alias("lines"), (acc["words"] + F.get("words", j)).alias("words"))).otherwise(acc)

            return F.aggregate(F.sequence(F.lit(1), lines), F.struct(F.lit(1).alias("lines"), F.get("words", i).alias("words")), add)

        def place(got: Column) -> Column:
            return F.when(got["words"] >= min_words, packed(i if step > 0 else i - (got["lines"] - 1), got["lines"]))

        room = (n - 1 - i) if step > 0 else i
        few = F.array(grow(F.least(room, F.lit(FEW))))
        tried = lambda got: F.when((got["words"] >= min_words) | (got["lines"] <= FEW) | (room <= FEW), place(got)).otherwise(place(grow(F.least(room, F.lit(min_words)))))
        beside = F.coalesce(F.get("at", i + step) == F.get("at", i) + step, F.lit(False))
        return F.when(beside, F.element_at(F.transform(few, tried), 1))

    each = F.sequence(F.lit(0), n - 1)
    alone = F.transform(F.filter(each, lambda i: F.get("words", i) >= min_words), lambda i: packed(i, F.lit(1)))
    small = F.filter(each, lambda i: F.get("words", i) < min_words)
    longer = F.concat(F.transform(small, lambda i: window(1, i)), F.transform(small, lambda i: window(-1, i)))
    return cut(docs.withColumn("windows", F.array_distinct(F.concat(alone, F.filter(longer, lambda x: x.isNotNull())))))


def intervals(docs: DataFrame) -> DataFrame:
    """Least windows with the interval of the suffix array that each lies in: (row, id, at, lines, k, length, r1, r2)."""
    found: DataFrame | None = None
    docs = cut(docs.filter(F.size("windows") > 0).withColumn("deepest", F.array_max(F.transform("windows", lambda x: x % PACK))))
    k = 0
    while True:
        width = 1 << k
        mine = F.filter("windows", lambda x: (x % PACK >= width) & (x % PACK < 2 * width))
        here = docs.select("row", "id", "at", "line", "rank", F.explode(mine).alias("w"))
        first, length = F.shiftright("w", 24).cast("int"), (F.col("w") % PACK).cast("int")
        here = here.select("row", "id", F.get("at", first).alias("at"), F.slice("line", first + 1, length).alias("lines"), F.lit(k).alias("k"), length.alias("length"), F.get("rank", first).alias("r1"), F.get("rank", first + length - width).alias("r2"))
        found = here if found is None else found.union(here)
        docs = docs.filter(F.col("deepest") >= 2 * width)
        pairs = F.transform(
            F.sequence(F.lit(0), F.size("at") - 1),
            lambda i: F.struct(i.alias("i"), F.get("rank", i).alias("r1"), F.when(F.coalesce(F.get("at", i + width) == F.get("at", i) + width, F.lit(False)), F.get("rank", i + width)).alias("r2")),
        )
        docs = docs.withColumn("pairs", pairs)
        open_ = lambda p: p["r1"].isNotNull() & p["r2"].isNotNull()
        rows = docs.select("row", F.explode(F.filter("pairs", open_)).alias("p")).select("row", "p.i", "p.r1", "p.r2")
        if rows.isEmpty():
            return found
        places = ranked(rows.select(F.col("r1").alias("k1"), F.col("r2").alias("k2")).distinct(), ["k1", "k2"])
        deeper = rows.join(places, (F.col("r1") == F.col("k1")) & (F.col("r2") == F.col("k2"))).groupBy(F.col("row").alias("_row")).agg(F.collect_list(F.struct("i", "rank")).alias("_ranks"))
        closed = F.transform(F.filter("pairs", lambda p: ~open_(p)), lambda p: F.struct(p["i"].alias("i"), F.lit(None).cast("long").alias("rank")))
        docs = cut(docs.withColumn("_closed", closed).drop("rank", "pairs").join(deeper, F.col("row") == F.col("_row")).withColumn("rank", F.sort_array(F.concat("_ranks", "_closed"))["rank"]).drop("_row", "_ranks", "_closed"))
        k += 1


def later_copies(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(row, n_windows, gone): for each row of ``docs`` with later copies, the numbers of the lines to delete."""
    if not 0 < min_words < PACK:
        raise ValueError(f"min_words lies between 1 and {PACK - 1}")
    found = cut(intervals(stretches(repeated_lines(cut(line_rows(docs, id_col, text_col))), min_words)))
    key = ["k", "length", "r1", "r2"]
    first = found.groupBy(*[F.col(c).alias(f"_{c}") for c in key]).agg(F.min(F.struct(F.col("id").isNull().alias("n"), "id", "row", "at")).alias("_first"), F.count(F.lit(1)).alias("_n")).filter("_n > 1")
    first = cut(first.drop("_n"))  # the join then has an exchange on either side, and a window that very many share is split
    same = F.lit(True)
    for c in key:
        same &= F.col(c) == F.col(f"_{c}")
    copies = found.join(first, same).filter((F.col("row") != F.col("_first.row")) | (F.col("at") != F.col("_first.at")))
    return copies.groupBy("row").agg(F.count(F.lit(1)).alias("n_windows"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("lines")))).alias("gone"))


def drop_lines(docs: DataFrame, gone: DataFrame, text_col: str = "text") -> DataFrame:
    """(doc, gone, kept): each row of ``docs`` as a struct, the numbers of its deleted lines (or null), and its text without them."""
    gone = gone.select(F.col("row").alias("_row"), "gone")
    out = packed_rows(settled(docs)).join(gone, F.col("row") == F.col("_row"), "left")
    text = F.col("doc")[text_col]
    lines = F.split(text, "\n")
    kept = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), "gone")
    left = F.element_at(F.transform(F.array(lines), lambda x: F.array_join(F.transform(kept, lambda i: F.get(x, i)), "\n")), 1)
    return out.select("doc", "gone", F.when(F.col("gone").isNull(), text).otherwise(left).alias("kept"))


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS, id_col: str = "doc_id", text_col: str = "text", length_col: str | None = "n_chars") -> DataFrame:
    """``docs`` without later copies; documents that lose all their words go. Columns as in ``docs``."""
    docs = settled(docs)
    out = drop_lines(docs, later_copies(docs, min_words, id_col, text_col), text_col).filter(F.col("gone").isNull() | F.col("kept").rlike(WORD))
    changed = {text_col: F.col("kept")} | ({length_col: F.length("kept").cast("long")} if length_col in docs.columns else {})
    return unpacked(out, docs.columns, **changed)
