"""The pipeline's near-duplicates against all pairs."""

from __future__ import annotations

import random
import re

import numpy as np

import corpus_pipeline
from netspot.llm import similar

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_kept(rows):
    sets = {}
    for i, t in rows:
        w = WORD.findall((t or "").lower())
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}
    for _ in sets:
        old = dict(root)
        for a in sets:
            for b in sets:
                if root[b] < root[a] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                    root[a] = root[b]
        if root == old:
            break
    return sorted(i for i in root if root[i] == i)


def test_stage_keeps_one_of_all_that_are_similar(spark, tmp_path):
    rng = random.Random(8)
    words = [f"w{k}" for k in range(3000)]
    common = " ".join(rng.choices(words, k=30))
    rows = [(0, ""), (1, None), (2, "two words"), (3, "Two Words")]
    for _ in range(12):
        base = rng.choices(words, k=rng.randint(60, 200))
        for _ in range(6):
            some = list(base)
            for _ in range(rng.randint(0, 6)):
                some[rng.randrange(len(some))] = "new"
            rows.append((len(rows), " ".join(some) + "\n" + common))
    rng.shuffle(rows)
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], schema).write.parquet(str(tmp_path / "in"))
    docs = spark.read.parquet(str(tmp_path / "in"))
    want = brute_kept(rows)
    assert 14 < len(want) < len(rows)
    assert sorted(r["doc_id"] for r in corpus_pipeline.simhash_near_dedup(spark, docs, "").collect()) == want


def test_prefixes_of_similar_sets_meet():
    rng = random.Random(2)
    for _ in range(300):
        n = rng.randint(1, 60)
        x = set(rng.sample(range(1000), n))
        y = set(x)
        for k in rng.sample(sorted(x), n // 9):
            y.remove(k)
            y.add(1000 + k)
        known = np.array(sorted(rng.sample(range(2000), 300)))
        common = known, np.array([rng.randint(3, 9) for _ in known])
        a, b = (similar.prefix(np.array(sorted(s)), common) for s in (x, y))
        if 5 * len(x & y) >= 4 * len(x | y):
            assert set(a.tolist()) & set(b.tolist())
