"""The pipeline's line rule: a fixed number of texts, lines of up to 49 words."""

from __future__ import annotations

import random

import corpus_pipeline


def test_lines_of_few_of_many_texts_and_long_notices_go(spark, tmp_path):
    rng = random.Random(4)
    body = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(7)) for _ in range(n))
    menu, notice, passage, rare = "Home About", body(35), body(50), body(20)
    rows = [(i, "\n".join([body(120), *([menu] if i < 15 else []), *([notice] if 20 <= i < 31 else []), *([passage] if 40 <= i < 60 else []), *([rare] if i >= 190 else [])])) for i in range(200)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], schema).write.parquet(str(tmp_path / "in"))
    out = {r["doc_id"]: r for r in corpus_pipeline.quality_rules(spark, spark.read.parquet(str(tmp_path / "in")), "").collect()}
    assert len(out) == 200
    for i, t in rows:
        want = "\n".join(x for x in t.split("\n") if x not in (menu, notice))
        assert out[i]["text"] == want and out[i]["n_chars"] == len(want)
    assert sum(passage in r["text"] for r in out.values()) == 20 and sum(rare in r["text"] for r in out.values()) == 10
