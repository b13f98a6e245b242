"""Quality rules with cross-document line frequency; DataFrame functions only.

A document fails the base rules if it is short or if most of its words stand in repeated three-word windows.
Across documents, each normalised line is hashed and the distinct documents of a host that have it are counted; a
line on more than ``LIMIT`` of them is boilerplate and is removed, whatever its length and however large the host.
A document of which more than half the words go that way is depleted and rejected.

``count="documents"`` tells documents apart by id. ``count="texts"`` counts documents of one text once, and ``long_line``
leaves lines from so many words alone: for a corpus that is deduplicated afterwards, where a text with many copies,
or a passage, is to stay once.

The counts are by row, so a host with a third of all rows only has more keys; the line table carries hashes,
never texts, and is reduced per task before it is shuffled. A 64-bit hash suffices: a wrong removal needs a
collision with one of the few lines above a limit.

Null, empty and blank texts have no words and fail. A null host is a host of its own. Repeated rows (one id) count
once per line; a row without id is a document of its own. Very long texts are handled whole. Extra columns of any name
are kept by ``apply_rules``; ``judge`` keeps nothing but its own columns. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.llm.common import SPACES, WORD, cut, packed_rows, row_key, settled, unpacked, words_of

MIN_WORDS = 50
WINDOW_BITS = 20  # of a packed number: which window; the others are its hash
LOW = (1 << WINDOW_BITS) - 1

LIMIT = 10  # production parameter of the line rule: documents of a host that may have a line


BROADCAST_ROWS = 500_000  # hashes that are broadcast; more are joined


def repeated_words(words: Column) -> Column:
    """Words in three-word windows that occur at least twice in the text, the first occurrence included.

    Windows are sorted as numbers that hold their hash and their place; neighbours with one hash repeat. Should
    two different windows ever share a hash, or a text exceed 2^20 words, the windows' words are sorted instead.
    """
    n = F.size(words)
    starts = F.sequence(F.lit(0), n - 3)
    window = lambda i: F.array(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2))
    packed = F.sort_array(F.transform(starts, lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)).bitwiseAND(F.lit(~LOW)).bitwiseOR(i.cast("long"))))
    high = lambda x: F.shiftright(x, WINDOW_BITS)
    near = lambda s, x, k: F.coalesce(high(F.get(s, k - 1)) == high(x), F.lit(False)) | F.coalesce(high(F.get(s, k + 1)) == high(x), F.lit(False))
    one = F.array(packed)  # binds the sorted array to a name, so that it is made once
    twice = F.flatten(F.transform(one, lambda s: F.filter(s, lambda x, k: near(s, x, k))))
    place = lambda x: x.bitwiseAND(F.lit(LOW)).cast("int")
    covered = lambda d: F.size(F.array_distinct(F.flatten(F.transform(d, lambda x: F.array(place(x), place(x) + 1, place(x) + 2)))))
    clash = lambda d: F.exists(
        F.sequence(F.lit(1), F.greatest(F.size(d) - 1, F.lit(1))),
        lambda k: F.coalesce((high(F.get(d, k)) == high(F.get(d, k - 1))) & (window(place(F.get(d, k))) != window(place(F.get(d, k - 1)))), F.lit(False)),
    )
    sure = F.element_at(F.transform(F.array(twice), lambda d: F.when(F.size(d) == 0, 0).when(clash(d), -1).otherwise(covered(d))), 1)
    return F.when(n < 4, 0).when(n > LOW, repeated_words_exactly(words)).otherwise(F.coalesce(F.nullif(sure, F.lit(-1)), repeated_words_exactly(words))).cast("long")


def repeated_words_exactly(words: Column) -> Column:
    """The same by sorting the windows themselves; slower."""
    entries = F.array_sort(F.transform(F.sequence(F.lit(0), F.size(words) - 3), lambda i: F.struct(F.get(words, i).alias("a"), F.get(words, i + 1).alias("b"), F.get(words, i + 2).alias("c"), i.alias("i"))))
    same = lambda x, y: F.coalesce((x["a"] == y["a"]) & (x["b"] == y["b"]) & (x["c"] == y["c"]), F.lit(False))
    twice = F.flatten(F.transform(F.array(entries), lambda s: F.filter(s, lambda x, k: same(x, F.get(s, k - 1)) | same(x, F.get(s, k + 1)))))
    return F.size(F.array_distinct(F.flatten(F.transform(twice, lambda x: F.array(x["i"], x["i"] + 1, x["i"] + 2)))))


def normal_line(line: Column) -> Column:
    """What two lines must share to be one: lower case, digits as one sign, single spaces."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), r"[0-9]+", "0"), SPACES, " "))


def has_word(line: Column) -> Column:
    return line.rlike(WORD)


def measure(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", long_line: int | None = None) -> DataFrame:
    """Base measures of every document, the hash of its text and, of its lines, hash and words."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    docs = settled(docs)
    out = docs.select(row_key(docs).alias("_row"), F.col(id_col).alias("doc_id"), F.col(source_col).alias("host"), text.alias("_text"))
    out = out.withColumn("_words", words_of(F.col("_text"))).withColumn("_lines", F.filter(F.split("_text", "\n"), has_word))
    lines = F.transform("_lines", lambda x: F.struct(F.xxhash64(normal_line(x)).alias("line"), F.size(words_of(x)).alias("words")))
    if long_line is not None:
        lines = F.filter(lines, lambda x: x["words"] < long_line)
    squeezed = F.regexp_replace("_text", SPACES, "")
    return out.select(
        "_row", "doc_id", "host",
        F.size("_words").cast("long").alias("n_words"),
        F.length(squeezed).cast("long").alias("word_chars"),
        (F.length(squeezed) - F.length(F.regexp_replace(squeezed, r"[#*$%&|<>]+", ""))).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        repeated_words(F.col("_words")).alias("n_repeat_words"),
        F.xxhash64("_text").alias("_text_hash"),
        lines.alias("_hashed"),
    )


def frequent_lines(measured: DataFrame, limit: int = LIMIT, count: str = "documents") -> DataFrame:
    """(host, line): lines that more than ``limit`` distinct documents (or texts) of the host have.

    Rows of one host are told apart by their id or their text. Most of these occur once, and their lines need no more than a count; only
    the lines of the others are made distinct."""
    one = {"documents": F.struct("doc_id", F.when(F.col("doc_id").isNull(), F.col("_row"))), "texts": F.struct(F.col("_text_hash"))}[count]
    named = measured.select("host", F.xxhash64(one).alias("one"), F.transform("_hashed", lambda x: x["line"]).alias("lines"))
    again = cut(named.groupBy(F.col("host").alias("_h"), F.col("one").alias("_one")).agg(F.count(F.lit(1)).alias("_n")).filter("_n > 1").select("_h", "_one"))
    again = F.broadcast(again) if again.count() <= BROADCAST_ROWS else again
    marked = named.join(again, F.col("host").eqNullSafe(F.col("_h")) & (F.col("one") == F.col("_one")), "left")
    lines = marked.select("host", F.explode(F.array_distinct("lines")).alias("line"), "_one")
    counted = lines.filter(F.col("_one").isNull()).groupBy("host", "line").agg(F.count(F.lit(1)).alias("n"))
    shared = lines.filter(F.col("_one").isNotNull()).distinct().groupBy("host", "line").agg(F.count(F.lit(1)).alias("n"))
    return counted.unionByName(shared).groupBy("host", "line").agg(F.sum("n").alias("n")).filter(F.col("n") > limit).select("host", "line")


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", limit: int = LIMIT, count: str = "texts", long_line: int | None = None) -> DataFrame:
    """One row per document: doc_id, the base measures, base_failed, n_boilerplate_words and kept."""
    return _verdicts(measure(docs, id_col, text_col, source_col, long_line), limit, count)[0]


def _verdicts(measured: DataFrame, limit: int = LIMIT, count: str = "texts") -> tuple[DataFrame, DataFrame]:
    measured = cut(measured)  # the measures are taken once; no texts in it
    frequent = cut(frequent_lines(measured, limit, count))
    frequent = F.broadcast(frequent) if frequent.count() <= BROADCAST_ROWS else frequent
    rows = measured.select("_row", F.col("host").alias("_host"), F.explode("_hashed").alias("x")).select("_row", "_host", F.col("x.line").alias("_line"), F.col("x.words").alias("_w"))
    lost = rows.join(frequent, F.col("_host").eqNullSafe(F.col("host")) & (F.col("_line") == F.col("line"))).groupBy(F.col("_row").alias("_lost_row")).agg(F.sum("_w").alias("_lost"), F.collect_set("_line").alias("_gone"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    out = (
        measured.drop("_hashed", "host", "_text_hash")
        .join(lost, F.col("_row") == F.col("_lost_row"), "left")
        .withColumn("base_failed", failed)
        .withColumn("n_boilerplate_words", F.coalesce("_lost", F.lit(0)).cast("long"))
        .withColumn("kept", ~failed & (2 * F.col("n_boilerplate_words") <= F.col("n_words")))
    )
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_boilerplate_words"), out.select("_row", "kept", "_gone")


def apply_rules(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", length_col: str | None = "n_chars", limit: int = LIMIT, count: str = "texts", long_line: int | None = None) -> DataFrame:
    """The kept documents without their boilerplate lines, with the columns of ``docs``. Rows are told apart by file and place,
    so that repeated ids are no matter."""
    docs = settled(docs)
    verdict = _verdicts(measure(docs, id_col, text_col, source_col, long_line), limit, count)[1].filter("kept").select("_row", "_gone")
    out = packed_rows(docs).join(verdict, F.col("row") == F.col("_row"))
    text = F.col("doc")[text_col]
    goes = lambda x: has_word(x) & F.array_contains("_gone", F.xxhash64(normal_line(x)))
    if long_line is not None:
        goes = lambda x: has_word(x) & (F.size(words_of(x)) < long_line) & F.array_contains("_gone", F.xxhash64(normal_line(x)))
    left = F.array_join(F.filter(F.split(text, "\n"), lambda x: ~goes(x)), "\n")
    text = F.when(F.col("_gone").isNull(), text).otherwise(left)
    return unpacked(out, docs.columns, **{text_col: text} | ({length_col: F.length(text).cast("long")} if length_col in docs.columns else {}))
