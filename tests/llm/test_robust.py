"""Rows keep their identity, long rows stay affordable, checks look at shorter runs, clashing names are kept."""

from __future__ import annotations

import collections
import random
import re
import time

import pytest
from pyspark.sql import functions as F

from netspot.llm import bpe, common, licenses, line_dedup, media, mixing, quality, queries, secrets, similar, simhash

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def texts(n: int) -> list[tuple]:
    rng = random.Random(2)
    words = ["".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(400)]
    line = lambda k: " ".join(rng.choices(words, k=k))
    base = [line(60) for _ in range(n // 3)]
    rows = []
    for i in range(n):
        t = rng.choice(base) + "\n" + line(rng.randint(5, 60))
        rows.append((i % (n - 5), t, "en", f"s{i % 3}", len(t)))
    return rows


@pytest.mark.parametrize("step", [simhash.keep_one, similar.keep_one, line_dedup.dedup_lines, quality.apply_rules, mixing.sample_mix], ids=lambda f: f.__module__)
def test_rows_are_the_same_however_files_are_split(spark, tmp_path, monkeypatch, step):
    path = str(tmp_path / "in")
    spark.createDataFrame(texts(400), SCHEMA).repartition(3).write.option("parquet.block.size", 4096).option("parquet.page.size", 1024).parquet(path)
    read = lambda: spark.read.parquet(path)
    want = collections.Counter(map(tuple, step(read()).collect()))
    turn = iter(range(10_000))

    def other_splits(df):
        spark.conf.set("spark.sql.files.minPartitionNum", 3 + 7 * next(turn) % 40)
        spark.conf.set("spark.sql.files.maxPartitionBytes", 3_000 + 4_000 * (next(turn) % 5))
        return real(df)

    real = common.core_common.cut
    monkeypatch.setattr(common.core_common, "cut", other_splits)
    try:
        out = step(read())
        spark.conf.set("spark.sql.files.minPartitionNum", 31)
        got = collections.Counter(map(tuple, out.collect()))
    finally:
        spark.conf.unset("spark.sql.files.minPartitionNum")
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert got == want and sum(want.values()) > 0


def test_other_inputs_are_numbered_once(spark, tmp_path):
    spark.createDataFrame(texts(60), SCHEMA).write.parquet(str(tmp_path / "in"))
    scan = spark.read.parquet(str(tmp_path / "in"))
    for docs in (scan, scan.filter("doc_id > 3").select("text", "doc_id"), scan.union(scan), scan.select(F.explode(F.split("text", " ")).alias("text")), scan.filter(F.rand() < 0.5), scan.withColumn("_metadata", F.lit(1))):
        settled = common.settled(docs)
        rows = [common.packed_rows(settled).select("row", F.col("doc.text").alias("t")).collect() for _ in range(2)]
        assert common.settled(docs) is settled and len({r["row"] for r in rows[0]}) == len(rows[0])
        assert set(map(tuple, rows[0])) == set(map(tuple, rows[1]))


def plain_detections(line: str) -> set[tuple]:
    words = set(line.split(" "))
    found = [(r.priority, m.end() - m.start(), -i, m.start(), m.end(), r.label) for i, r in enumerate(licenses.RULES) if r.keyword in words for m in re.finditer(f"(?<= ){r.pattern}(?= )", line)]
    return {d for d in found if not any(e[3] <= d[3] and d[4] <= e[4] and e[:3] > d[:3] for e in found)}


def test_licenses_with_very_many_matches(spark):
    rng = random.Random(4)
    parts = ["the gnu lesser general public license version 2 1 or later", "gpl", "under the mit license", "apache license version 2 0", "cc by nc sa 4 0", "all rights reserved", "free", "neither the name of x y nor the names of its contributors may be used to endorse or promote products", "neither the name of", "has waived all copyright and related or neighboring rights", "to the extent possible under law someone"]
    long_name = "neither the name of " + "some very long name " * 40 + "nor the names of its contributors may be used to endorse or promote products"
    texts = [" ".join(rng.choices(parts, k=k)) for k in (1, 5, 60, 300)] + [long_name, "to the extent possible under law " + "a b c " * 60 + "has waived all copyright and related or neighboring rights"]
    got = {r["doc_id"]: {(d["label"], d["start"], d["end"]) for d in r["found"]} for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, t in enumerate(texts):
        assert got[i] == {(d[5], d[3], d[4]) for d in plain_detections(f" {t} ")}, i
    assert any(x[0] == "bsd-3-clause" for x in got[4]) and any(x[0] == "cc0-1" for x in got[5])
    many = spark.createDataFrame([(0, "licensed under the mit license all rights reserved " * 5_000), (1, "neither the name of someone " * 20_000)], "doc_id long, text string")
    began = time.perf_counter()
    rows = {r["doc_id"]: r for r in licenses.digest_columns(licenses.scan(many)).collect()}
    assert rows[0]["n_base"] == 5_000 and rows[1]["labels"] == "" and time.perf_counter() - began < 60


def test_secrets_before_other_words():
    kinds = lambda t: [(k, t[s:e]) for s, e, k in secrets.scan(t)]
    assert ("account", "IBAN: DE89370400440532013000") in kinds("IBAN: DE89370400440532013000 BIC COBADEFF is")
    assert ("account", "IBAN DE89 3704 0044 0532 0130 00") in kinds("IBAN DE89 3704 0044 0532 0130 00 BIC COBADEFF")
    assert ("card", "card: 4111111111111111") in kinds("card: 4111111111111111 05/27")
    assert ("card", "card 4111 1111 1111 1111") in kinds("card 4111 1111 1111 1111 123")
    assert not kinds("card 4111111111111112 05/27") and not kinds("card: 41111111111111111111111")
    assert kinds(f"see https://user:{'p' * 80}@host.org/x")[0][1].endswith("@host.org")
    assert kinds(f"see https://{'u' * 90}:pass@host.org")[0][0] == "url"


def test_bpe_keeps_columns_of_its_own_names(spark):
    docs = spark.createDataFrame([(1, "a b", 5, "x")], "doc_id long, text string, n_tokens int, token_ids string")
    out = bpe.encode_rows(docs, bpe.share_vocabulary(spark, *queries.vocabulary_file()))
    row = out.first()
    assert out.columns == ["doc_id", "text", "_n_tokens", "_token_ids", "token_ids", "n_tokens", "round_trip"]
    assert (row["_n_tokens"], row["_token_ids"], row["n_tokens"], row["round_trip"]) == (5, "x", 2, True)


def test_weights_may_lack_and_repeat_sources(spark):
    docs = spark.createDataFrame([(i, "w " * 10, f"s{i % 3}") for i in range(30)], "doc_id long, text string, source string")
    weights = spark.createDataFrame([("s0", 1.0), ("s0", 1.0), ("s1", 1.0)], "source string, weight double")
    rows = mixing.mix(docs, weights=weights).collect()
    assert len(rows) == 30 and {r["source"]: (r["source_size"], round(r["target"])) for r in rows} == {"s0": (100, 200), "s1": (100, 100), "s2": (100, 0)}



@pytest.mark.parametrize("min_words", [5_000])
def test_long_windows(spark, tmp_path, min_words):
    line = " ".join(["w"] * 10)
    body = "\n".join(f"{line} {k}" for k in range(600))
    spark.createDataFrame([(0, body), (1, body)], "doc_id long, text string").write.parquet(str(tmp_path / "in"))
    out = line_dedup.dedup_lines(spark.read.parquet(str(tmp_path / "in")), min_words)
    assert [r["doc_id"] for r in out.collect()] == [0]
    with pytest.raises(ValueError):
        line_dedup.later_copies(out, 1 << 24)


def test_cosine_hash_equals_the_plain_transform():
    import math

    import numpy as np

    rng = np.random.default_rng(3)
    for rows in (1, 5, 32, 47):
        samples = rng.integers(0, 256, (rows, media.ROW)).astype(np.uint8)
        grey = [[sum(map(int, samples[y, 3 * x : 3 * x + 3])) / 3 for x in range(media.WIDTH)] for y in range(rows)]

        def mean(y0, y1, x0, x1, grey=grey, rows=rows):
            total = 0.0
            for y in range(int(y0), min(rows, math.ceil(y1))):
                for x in range(int(x0), min(media.WIDTH, math.ceil(x1))):
                    total += grey[y][x] * (min(y + 1, y1) - max(y, y0)) * (min(x + 1, x1) - max(x, x0))
            return total / ((y1 - y0) * (x1 - x0))

        cells = [[mean(i * rows / 32, (i + 1) * rows / 32, j * 2.0, (j + 1) * 2.0) for j in range(32)] for i in range(32)]
        turn = lambda k, n: math.cos(math.pi * (2 * n + 1) * k / 64)
        low = [round(sum(cells[i][j] * turn(u, i) * turn(v, j) for i in range(32) for j in range(32)), 6) for u in range(8) for v in range(8)]
        middle = sorted(low[1:])[31]
        bits = "".join("0" if k == 0 else str(int(x > middle)) for k, x in enumerate(low))
        assert media.cosine_hash(samples) == f"{int(bits, 2):016x}"
