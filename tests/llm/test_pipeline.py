"""The pipeline against a plain version of all its stages."""

from __future__ import annotations

import collections
import hashlib
import re

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from netspot.llm import bpe, queries
from tests.llm.test_operators import WORD, brute_gone, brute_measures
from tests.llm.test_similar import brute_kept

SF = "/root/testdata/sf0.001"


def plain_quality(docs):
    """A line of up to 49 words that more than ten texts of its source have goes; copies of a text are one text."""
    line_texts = collections.defaultdict(set)
    normal = lambda x: re.sub(r"[\x20\x09-\x0D]+", " ", re.sub("[0-9]+", "0", x.lower())).strip(" ")
    short = lambda x: WORD.search(x) and len(WORD.findall(x)) < 50
    for d in docs:
        for x in d["text"].split("\n"):
            if short(x):
                line_texts[d["source"], normal(x)].add(d["text"])
    often = {k for k, v in line_texts.items() if len(v) > 10}
    out = []
    for d in docs:
        n, *_, failed = brute_measures(d["text"])
        lines = d["text"].split("\n")
        gone = [x for x in lines if short(x) and (d["source"], normal(x)) in often]
        if not failed and 2 * sum(len(WORD.findall(x)) for x in gone) <= n:
            out.append(d | {"text": "\n".join(x for x in lines if x not in gone)} if gone else d)
    return out


def plain_lines(docs):
    docs = sorted(docs, key=lambda d: d["doc_id"])
    out = []
    for d, gone in zip(docs, brute_gone([(d["doc_id"], d["text"]) for d in docs]), strict=True):
        text = "\n".join(x for k, x in enumerate(d["text"].split("\n")) if k not in gone)
        if not gone or WORD.search(text):
            out.append(d | {"text": text})
    return out


def plain_near(docs):
    """One of each group whose sets of five-word shingles have a similarity of 0.8, the threshold that stages on word shingles take."""
    kept = set(brute_kept([(d["doc_id"], d["text"]) for d in docs]))
    return [d for d in docs if d["doc_id"] in kept]


def plain_mix(docs):
    by = collections.defaultdict(list)
    for d in docs:
        by[d["source"]].append((hashlib.md5(f"17|{d['doc_id']}|{len(d['text'])}".encode()).hexdigest()[:15], len(WORD.findall(d["text"])), d))
    size = {s: sum(n for _, n, _ in rows) for s, rows in by.items()}
    weight = {s: float(i % 3 + 1) for i, s in enumerate(sorted(size))}
    fixed: dict[str, float] = {}
    while True:
        free = [s for s in size if s not in fixed]
        level = (sum(size.values()) - sum(fixed.values())) / sum(weight[s] for s in free)
        over = [s for s in free if level * weight[s] > 3 * size[s]]
        if not over:
            break
        fixed |= {s: 3.0 * size[s] for s in over}
    target = {s: fixed.get(s, level * weight[s]) for s in size}
    out = []
    for s, rows in by.items():
        whole = int(target[s] // size[s])
        need, total = round(target[s] - whole * size[s]), 0
        for _, n, d in sorted(rows, key=lambda r: r[0]):
            extra = need > 0 and 2 * (need - total) >= n
            out += [d] * (whole + extra)
            total += n
    return out


def test_stages_and_run_equal_the_plain_version(spark):
    import tiktoken

    path, pattern = queries.vocabulary_file()
    library = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(path), special_tokens={})
    docs = [r.asDict() for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    for stage in (plain_quality, plain_lines, plain_near, plain_mix):
        docs = stage(docs)
    want = collections.Counter((d["doc_id"], d["text"], d["source"], d["lang"], len(d["text"]), tuple(library.encode_ordinary(d["text"]))) for d in docs)
    rows = corpus_pipeline.run(spark, SF).collect()
    assert collections.Counter((r["doc_id"], r["text"], r["source"], r["lang"], r["n_chars"], tuple(r["token_ids"])) for r in rows) == want
    assert all(r["round_trip"] and r["n_tokens"] == len(r["token_ids"]) for r in rows)


def test_stages_keep_the_columns_and_take_empty_tables(spark, tmp_path):
    given = spark.read.parquet(f"{SF}/documents.parquet")
    docs = given.limit(0)
    assert len(corpus_pipeline.STAGES) in (4, 5)
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, SF)
        assert out.columns[:5] == given.columns
        if i + 1 < len(corpus_pipeline.STAGES):
            assert out.schema.simpleString() == given.schema.simpleString()
        out.write.parquet(str(tmp_path / str(i)))
        docs = spark.read.parquet(str(tmp_path / str(i)))
        assert docs.count() == 0


@pytest.mark.parametrize("nulls", [["text"], ["source"], ["doc_id"], ["lang", "n_chars"]])
def test_stages_take_nulls_in_any_column(spark, tmp_path, nulls):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for c in nulls:
        docs = docs.withColumn(c, F.when(F.col("doc_id") % 3 != 0, F.col(c)))
    docs.write.parquet(str(tmp_path / "in"))
    docs = spark.read.parquet(str(tmp_path / "in"))
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(str(tmp_path / str(i)))
        docs = spark.read.parquet(str(tmp_path / str(i)))
    assert docs.count() > 0
