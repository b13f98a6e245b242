"""Wrapper induction against plain versions, and pages that are awkward."""

from __future__ import annotations

import collections
import random

import pytest

from netspot.llm import html_text as H

SCHEMA = "page_id long, url string, html string, text string, host string, shape string, _html string"


def brute_size(a, b):
    """Largest order-preserving match by trying every way to pair the children."""
    if a[0] != b[0]:
        return 0

    def best(xs, ys):
        if not xs or not ys:
            return 0
        return max(best(xs[1:], ys), best(xs, ys[1:]), brute_size(xs[0], ys[0]) + best(xs[1:], ys[1:]))

    return 1 + best(a[1], b[1])


def random_tree(rng, depth=0):
    return [rng.choice("ab") if depth else "r", [random_tree(rng, depth + 1) for _ in range(rng.randint(0, 3 if depth < 3 else 0))]]


def flat(tree, depth=0):
    return [(depth, tree[0])] + [x for c in tree[1] for x in flat(c, depth + 1)]


def test_match_is_the_largest():
    rng = random.Random(1)
    for _ in range(200):
        a, b = random_tree(rng), random_tree(rng)
        fa, fb = flat(a), flat(b)
        got = H.tree_match(fa, fb)
        assert len(got) == brute_size(a, b)
        assert all(fa[i] == fb[j] for i, j in got) and all(i < k and j < m for (i, j), (k, m) in zip(got, got[1:], strict=False))


def page(rng, i):
    word = lambda n: " ".join(rng.choice("abcdefgh") * 4 + str(rng.randint(0, 99)) for _ in range(n))
    items = "".join(f"<li>{word(3)}" for _ in range(rng.randint(1, 3)))
    extra = f"<h2>{word(4)}</h2>" if rng.random() < 0.4 else ""
    share = "<p>Share this story with friends</p>" if i % 20 else ""
    return f"<html><head><style>p{{}}</style></head><body><ul><li>Home<li>Contact</ul><div class=x><p>{word(12)}</p>{share}{extra}<ul>{items}</ul><p>{word(9)}</p></div><div>All rights {i % 2}</div></body></html>"


def plain_template(pages):
    """Values at aligned slots counted in plain Python."""
    rows = [(p, H.fold(r), H.values_of(r), r) for p in pages for r in [H.parse(p)]]
    shapes = collections.Counter(H.written(f[0]) for s in {(v[1], H.written(f[0])) for _, f, v, _ in rows} for _, f, v, _ in rows if (v[1], H.written(f[0])) == s)
    distinct = collections.Counter(s for _, s in {(v[1], H.written(f[0])) for _, f, v, _ in rows})
    reference = max(distinct, key=lambda s: (distinct[s], H.digest(s)))
    assert shapes
    slot, value = collections.defaultdict(set), collections.defaultdict(set)
    for _, (shape, members), (values, key), _ in rows:
        for i, j in H.tree_match(shape, H.read(reference)):
            for n in members[i]:
                if j and n.tag in H.VALUED and id(n) in values:
                    slot[j].add(key)
                    value[j, values[id(n)]].add(key)
    return reference, sorted(k for k, v in value.items() if len(v) >= 3 and len(v) >= 0.9 * len(slot[k[0]]))


def test_constant_nodes_of_a_host_are_its_template(spark, tmp_path):
    rng = random.Random(5)
    rows = [(i, f"https://h{h}.org/{i}", page(rng, i)) for h, n in enumerate((30, 3, 2, 12)) for i in range(100 * h, 100 * h + n)]
    rows += [rows[0], (900, "https://copy.org/1", page(random.Random(9), 1)), (901, "https://copy.org/2", page(random.Random(9), 1)), (902, "https://copy.org/3", page(random.Random(9), 1))]
    spark.createDataFrame([(*r, "t", "h", "s", "x") for r in rows], SCHEMA).write.parquet(str(tmp_path / "p"))
    pages = spark.read.parquet(str(tmp_path / "p"))
    got = {r["host"]: (r["reference"], list(zip(r["slots"], r["texts"], strict=True))) for r in H.induce(pages).collect()}
    by = collections.defaultdict(list)
    for _, u, h in rows:
        by[u.split("/")[2]].append(h)
    want = {host: plain_template(ps) for host, ps in by.items()}
    assert got == {k: v for k, v in want.items() if v[1]} and set(got) == {"h0.org", "h1.org", "h3.org"}
    out = {r["page_id"]: r["text"] for r in H.extract(pages).collect()}
    for i, u, h in rows:
        assert out[i] == H.main_text(h, want[u.split("/")[2]][0], *zip(*want[u.split("/")[2]][1], strict=True)) if u.split("/")[2] in got else H.main_text(h)
    assert all("Share" not in out[i] and "Home" not in out[i] and out[i].count("\n") >= 2 for i in range(30))
    assert "Share" in out[201] and out[900] == out[901] == out[902] != ""  # two pages, or copies of one, tell nothing


@pytest.mark.parametrize("html", ['<div class="content has-sidebar"><p>the text</div>', '<article class="post comments-open"><p>the text</article>', '<article class="post category-social"><p>the text</article>', '<main><section id="related-work"><p>the text</section></main>', '<body><div class="widget"><p>the text</div>'])
def test_names_do_not_empty_a_page(html):
    assert H.main_text(html) == "the text"


def test_deep_and_wide_pages(spark):
    deep = "<div>" * 50_000 + "deep text"
    articles = "<article>" * 5_000 + "nested"
    mixed = "<article>" + "<p>x</p><ul><li>y</ul>" * 5_000 + "</article>"
    assert H.main_text(deep) == "deep text" and H.main_text(articles) == "nested" and H.main_text(mixed).count("\n") == 9_999
    assert len(H.tree_match(*[H.fold(H.parse(deep))[0]] * 2)) == 50_001
    a, b = H.fold(H.parse(deep))[0], H.fold(H.parse("<div>" * 40_000 + "<p>z"))[0]
    assert len(H.tree_match(a, b)) == 40_001
    rows = [(i, "http://a.b/", x, None, None, None, None) for i, x in enumerate([deep, articles, mixed, None, ""])]
    assert {r["page_id"]: len(r["text"]) for r in H.extract(spark.createDataFrame(rows, SCHEMA)).collect()}[0] == 9
