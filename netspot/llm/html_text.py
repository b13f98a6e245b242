"""Main text of web pages by wrapper induction.

Pages become DOM trees (tolerant parsing: implied and missing end tags, raw text elements, cut-off markup).
A page's *shape* is its tree of elements in which the children of one label are one slot. Of each host the most
frequent shape is the reference; every page's shape is aligned with it by simple tree matching (the largest
order-preserving match of two trees with equal labels). Each element has a value, a hash of all text and elements
in it. A value that the pages of a host have at one aligned slot, nearly all of them, is a constant node and
template, be it a box, a paragraph, a list or a heading; all other values of the slot vary and are content. What a
node's own name says (navigation, footer, advert, comments, form, ...) comes on top, because such places may vary
from page to page as well; names that would leave no text at all are not believed.

Pages whose main regions have the same longest block count as one, so that copies of an article do not make it template. The table of
values holds hashes, no texts, and is counted per slot and value, so a host with a third of all pages is many keys;
shapes meet their reference under a salt. The wrappers (a few numbers per host) are broadcast only after their size
has been added up; beyond the bound they are joined by salted host instead.

Null and empty pages give an empty text; so do pages of markup only. A page without any main region gives what is left of
its body; a page that is nothing but template keeps its text. Repeated rows count as one page; ties between references go
to the greater shape. Nothing is cut, whatever a page's length or depth: no step recurses. Pages without a host are a host of
their own. An empty table gives an empty result; extra columns of any name are not looked at.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.llm.common import cut
from netspot.shipping import ship

#: Classes of elements.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe xmp noembed noframes".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main nav ol optgroup option p pre section summary table tbody td tfoot th thead tr ul".split()
)
CLOSES_P = BLOCKS - frozenset("body html caption tbody thead tfoot tr td th option optgroup legend".split())
IMPLIED = {
    "li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "option": ({"option"}, {"select", "datalist"}),
    "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"}),
    "tbody": ({"tr", "td", "th", "thead", "tbody"}, {"table"}), "tfoot": ({"tr", "td", "th", "thead", "tbody"}, {"table"}), "body": ({"head"}, {"html"}),
}
NEVER = frozenset("head script style noscript noembed noframes template iframe object embed svg canvas nav aside footer form button input select textarea label dialog menu audio video map title datalist".split())
ROLES = frozenset("navigation banner complementary contentinfo search alert alertdialog dialog form menu menubar toolbar tablist note".split())
WORDS_OUT = frozenset(
    "ad ads advert adverts advertisement advertising adbox banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies copyright disqus footer form header login masthead menu menus modal nav navbar navigation newsletter notice notices notification overlay pager pagination popup promo promoted promotion related recommended respond reply replies search share sharing sidebar signup skip social sponsor sponsored subscribe subscription teaser toolbar topbar widget widgets".split()
)
#: Words that may stand beside one of those in a name without changing what it says; "has-sidebar" or "related-work" say something else.
BESIDE = frozenset("area bar block box bottom button buttons byline container content entry footer global header icon icons inner item items left link links list main mobile outer page post posts primary region right row secondary section site slot stories story tools top unit wrap wrapper".split())
MAIN_WORDS = frozenset("article articlebody content entry main post story".split())
CONTAINERS = frozenset("div section span small center figure table details".split())

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)(?:>|\Z)", re.DOTALL)
ATTRIBUTE = re.compile(r"([^\s=/>\"']+)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))|([^\s=/>\"']+)")
SPACE = re.compile(r"\s+")
NAME = re.compile(r"[A-Za-z]+(?:-[A-Za-z]+)*")


def says_out(name: str) -> bool:
    """Whether a class or id names a place that is not content: one of the words, alone or beside words that add nothing."""
    parts = name.split("-")
    return any(p in WORDS_OUT for p in parts) and all(p in WORDS_OUT or p in BESIDE or len(p) == 1 for p in parts)


class Node:
    __slots__ = ("tag", "names", "out", "named_out", "main", "children")

    def __init__(self, tag: str, raw: str = ""):
        self.tag, self.children = tag, []
        self.names: tuple[str, ...] = ()
        self.named_out = False
        self.out, self.main = tag in NEVER, tag in ("article", "main")
        if raw and not raw.isspace():
            a = {}
            for m in ATTRIBUTE.finditer(raw):
                a.setdefault((m[1] or m[5]).lower(), entities.unescape(m[2] or m[3] or m[4] or ""))
            self.names = tuple(sorted({w.lower() for k in ("class", "id") for w in NAME.findall(a.get(k, ""))}))
            role = a.get("role", "").lower()
            self.named_out = tag not in ("html", "body", "main") and any(map(says_out, self.names))
            self.out = self.out or role in ROLES or "hidden" in a or a.get("aria-hidden") == "true" or "display:none" in a.get("style", "").replace(" ", "").lower()
            self.main = self.main or role in ("main", "article") or "articlebody" in a.get("itemprop", "").lower()

    @property
    def label(self) -> str:
        return ".".join((self.tag, *self.names))


def parse(page: str) -> Node:
    """DOM tree of a page; texts are children of type str, character references decoded."""
    root = Node("html")
    stack, at, end = [root], 0, len(page)
    while at < end:
        m = TOKEN.search(page, at)
        start = m.start() if m else end
        if start > at:
            stack[-1].children.append(entities.unescape(page[at:start]))
        if not m:
            break
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag or (m[5] and page[at - 1] != ">"):
            continue  # a comment, a declaration, or cut off inside a tag
        if m[1] or m[4]:
            if tag == "p" and all(n.tag != "p" for n in stack):
                continue
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
                if stack[i].tag in ("article", "table", "nav", "aside", "footer", "main", "section", "form", "td", "th") and tag not in BLOCKS:
                    break  # a stray end tag of an inline element doesn't leave its block
            continue
        if tag == "html":
            continue
        if tag in CLOSES_P:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    del stack[i:]
                    break
                if stack[i].tag in ("td", "th", "div", "article", "section", "button"):
                    break
        if tag in IMPLIED:
            ends, scope = IMPLIED[tag]
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in ends:
                    while i > 1 and stack[i - 1].tag in ends:
                        i -= 1
                    del stack[i:]
                    break
                if stack[i].tag in scope:
                    break
        raw = m[3] if m[2] else m[6]
        node = Node(tag, raw)
        stack[-1].children.append(node)
        if tag in RAW:
            close = re.compile(rf"</{tag}\s*>", re.IGNORECASE).search(page, at)
            inside = page[at : close.start() if close else end]
            node.children.append(entities.unescape(inside) if tag in ("textarea", "title") else inside)
            at = close.end() if close else end
        elif tag not in VOID and not raw.rstrip().endswith("/") or (tag not in VOID and tag in BLOCKS):
            stack.append(node)
    return root


def walk_text(node: Node, skip: frozenset | set = frozenset(), names: bool = True) -> list[str]:
    """Blocks of a subtree in page order, without what its elements (and, unless told otherwise, their names) exclude and without the
    nodes in ``skip``."""
    blocks: list[str] = []
    line: list[str] = []

    def flush() -> None:
        text = SPACE.sub(" ", "".join(line)).strip()
        if text:
            blocks.append(text)
        line.clear()

    todo: list = [(node, True)]
    while todo:
        item, opening = todo.pop()
        if isinstance(item, str):
            line.append(item)
            continue
        block = item.tag in BLOCKS
        if block:
            flush()
        if not opening:
            continue
        if item.tag == "br":
            line.append(" ")
        if item is not node and (item.out or names and item.named_out or id(item) in skip):
            continue
        if block:
            todo.append((item, False))
        todo += [(c, True) for c in reversed(item.children)]
    flush()
    return blocks


def nodes_of(root: Node, names: bool = True) -> Iterator[Node]:
    """Elements of a page that nothing excludes, in page order."""
    todo = [root]
    while todo:
        n = todo.pop()
        yield n
        todo += [c for c in reversed(n.children) if isinstance(c, Node) and not c.out and not (names and c.named_out)]


def text_sizes(root: Node, skip: set, names: bool) -> dict[int, int]:
    """Characters of text, white space left out, in each element that nothing excludes; every element is visited once."""
    order, todo = [], [root]
    while todo:
        n = todo.pop()
        order.append(n)
        todo += [c for c in n.children if isinstance(c, Node) and not c.out and not (names and c.named_out) and id(c) not in skip]
    size: dict[int, int] = {}
    for n in reversed(order):
        size[id(n)] = sum(len("".join(c.split())) if isinstance(c, str) else size.get(id(c), 0) for c in n.children)
    return size


def main_region(root: Node, skip: set, names: bool = True) -> Node:
    """The article: the largest one by text, else the main element, else what is named like one, else everything."""
    size = text_sizes(root, skip, names)
    free = [n for n in nodes_of(root, names) if id(n) in size]
    for test in (lambda n: n.tag == "article", lambda n: n.main, lambda n: n.tag in ("div", "section", "td") and MAIN_WORDS & {p for x in n.names for p in x.split("-")}):
        found = [n for n in free if test(n)]
        if found and size[id(best := max(found, key=lambda n: size[id(n)]))]:
            return best
    return root


def fold(root: Node) -> tuple[list[tuple[int, str]], list[list[Node]]]:
    """Shape in preorder as (depth, label), children of one label as one slot, and the page's elements of each slot."""
    shape: list[tuple[int, str]] = []
    members: list[list[Node]] = []
    todo: list[tuple[int, list[Node]]] = [(0, [root])]
    while todo:
        depth, group = todo.pop()
        shape.append((depth, group[0].label))
        members.append(group)
        kids: dict[str, list[Node]] = {}
        for n in group:
            for c in n.children:
                if isinstance(c, Node) and c.tag not in VOID:
                    kids.setdefault(c.label, []).append(c)
        todo += [(depth + 1, k) for k in reversed(kids.values())]
    return shape, members


def _children(shape: list[tuple[int, str]]) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in shape]
    path: list[int] = []
    for i, (depth, _) in enumerate(shape):
        del path[depth:]
        if path:
            out[path[-1]].append(i)
        path.append(i)
    return out


def tree_match(a: list[tuple[int, str]], b: list[tuple[int, str]]) -> list[tuple[int, int]]:
    """Simple tree matching: pairs of preorder numbers of the largest match that keeps labels, order and parents."""
    if not a or not b or a[0][1] != b[0][1]:
        return []
    if a == b:
        return [(i, i) for i in range(len(a))]
    below_a, below_b = _children(a), _children(b)
    pairs, seen = [(0, 0)], 0
    while seen < len(pairs):  # all pairs that can matter; a pair comes after that of its parents
        x, y = pairs[seen]
        seen += 1
        where: dict[str, list[int]] = {}
        for j in below_b[y]:
            where.setdefault(b[j][1], []).append(j)
        pairs += [(i, j) for i in below_a[x] for j in where.get(a[i][1], ())]
    size: dict[tuple[int, int], int] = {}
    tables: dict[tuple[int, int], list[list[int]]] = {}
    for x, y in reversed(pairs):
        best = [[0] * (len(below_b[y]) + 1)]
        for i in below_a[x]:
            above, row = best[-1], [0]
            for k, j in enumerate(below_b[y], 1):
                row.append(max(above[k], row[k - 1], above[k - 1] + size.get((i, j), 0)))
            best.append(row)
        tables[x, y], size[x, y] = best, best[-1][-1] + 1
    out, todo = [], [(0, 0)]
    while todo:
        x, y = todo.pop()
        out.append((x, y))
        best, i, j = tables[x, y], len(below_a[x]), len(below_b[y])
        while i and j:
            if best[i][j] == best[i - 1][j]:
                i -= 1
            elif best[i][j] == best[i][j - 1]:
                j -= 1
            else:
                i, j = i - 1, j - 1
                todo.append((below_a[x][i], below_b[y][j]))
    return sorted(out)


def values_of(root: Node) -> tuple[dict[int, int], int]:
    """Hash of all text and elements in each element that has any, and that of the longest element of the main region by its own text."""
    inside = {id(n) for n in nodes_of(main_region(root, set()))}
    order, todo = [], [root]
    while todo:
        n = todo.pop()
        order.append(n)
        todo += [c for c in n.children if isinstance(c, Node)]
    value: dict[int, int] = {}
    longest, key = 0, 0
    for n in reversed(order):
        parts = []
        length = 0
        for c in n.children:
            if isinstance(c, str):
                text = SPACE.sub(" ", c).strip()
                if text:
                    parts.append(text)
                    length += len(text)
            elif id(c) in value:
                parts.append(f"\x00{c.tag}{value[id(c)]}")
        if parts:
            value[id(n)] = digest("\x01".join(parts))
            if length > longest and id(n) in inside:
                longest, key = length, value[id(n)]
    return value, key


def digest(text: str) -> int:
    return xxhash.xxh64_intdigest(text.encode("utf-8", "surrogatepass")) - (1 << 63)


def written(shape: list[tuple[int, str]]) -> str:
    return "\n".join(f"{depth} {label}" for depth, label in shape)


def read(shape: str) -> list[tuple[int, str]]:
    return [(int(d), label) for d, _, label in (x.partition(" ") for x in shape.split("\n"))]


VALUED = BLOCKS | CONTAINERS | RAW


def slots_of(members: list[list[Node]], value: dict[int, int]) -> list[tuple[int, int]]:
    """(slot, value) of the elements that can be template, each once."""
    return [(i, v) for i, group in enumerate(members) if i and group[0].tag in VALUED for v in sorted({value[id(n)] for n in group if id(n) in value})]


def shape_row(page: str) -> tuple[str, list[int], list[int], int, int]:
    """Shape, slots and values of its elements, what tells the page from others, and the shape's hash."""
    root = parse(page)
    shape, members = fold(root)
    value, key = values_of(root)
    slots = slots_of(members, value)
    text = written(shape)
    return text, [i for i, _ in slots], [v for _, v in slots], key, digest(text)


SHAPE_SCHEMA = "host string, shape string, places array<int>, texts array<long>, page long, form long"
SALTS = 64
LEAST_PAGES = 3  # what fewer pages have in common may be chance
CONSTANT = 0.9
BROADCAST_BYTES = 32 << 20


def host_of(url):
    return F.coalesce(F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def shapes(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    ship(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [shape_row(x or "") for x in b.column("_html").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column("_host"), pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.list_(pa.int32())), pa.array([r[2] for r in rows], pa.list_(pa.int64())), pa.array([r[3] for r in rows], pa.int64()), pa.array([r[4] for r in rows], pa.int64())],
                ["host", "shape", "places", "texts", "page", "form"],
            )

    return pages.select(host_of(F.col(url_col)).alias("_host"), F.col(html_col).alias("_html")).mapInArrow(run, SHAPE_SCHEMA)


def induce(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Wrappers: one row per host with constant nodes: host, reference (its shape), slots and values of its template."""
    table = cut(shapes(pages, url_col, html_col))
    forms = table.select("host", "page", "form").distinct().groupBy("host", "form").agg(F.count(F.lit(1)).alias("n"))
    best = forms.groupBy("host").agg(F.max_by("form", F.struct("n", "form")).alias("form"), F.sum("n").alias("n")).filter(F.col("n") >= LEAST_PAGES)
    best = cut(best.select(F.col("host").alias("_h"), F.col("form").alias("_f")))
    reference = table.select("host", "form", "shape").join(best, (F.col("host") == F.col("_h")) & (F.col("form") == F.col("_f")))
    reference = cut(reference.groupBy("host").agg(F.min("shape").alias("reference")))
    joined = with_hosts(table, reference, F.col("page")).select(F.xxhash64("host").alias("host"), "page", "shape", "reference", "places", "texts")

    def align(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[tuple[str, str], dict[int, int]] = {}
        for b in batches:
            hosts, ids, slots, texts = [], [], [], []
            for host, page, shape, ref, places, values in zip(*(b.column(c).to_pylist() for c in ("host", "page", "shape", "reference", "places", "texts")), strict=True):
                if (shape, ref) not in known:
                    if len(known) > 20_000:
                        known.clear()
                    known[shape, ref] = dict(tree_match(read(shape), read(ref)))
                pairs = known[shape, ref]
                here = [(pairs[p], v) for p, v in zip(places, values, strict=True) if p in pairs]
                for slot in {s for s, _ in here}:  # value 0 stands for the slot itself
                    here.append((slot, 0))
                hosts += [host] * len(here)
                ids += [page] * len(here)
                slots += [s for s, _ in here]
                texts += [v for _, v in here]
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.int64()), pa.array(ids, pa.int64()), pa.array(slots, pa.int32()), pa.array(texts, pa.int64())], ["host", "page", "slot", "text"])

    rows = joined.mapInArrow(align, "host long, page long, slot int, text long")
    # pages of one longest block are one page
    counted = cut(rows.distinct().groupBy("host", "slot", "text").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= LEAST_PAGES))
    whole = counted.filter("text = 0").select(F.col("host").alias("_h"), F.col("slot").alias("_s"), F.col("n").alias("pages"))
    constant = counted.filter("text <> 0").join(whole, (F.col("host") == F.col("_h")) & (F.col("slot") == F.col("_s"))).filter(F.col("n") >= CONSTANT * F.col("pages"))
    found = constant.groupBy(F.col("host").alias("_h")).agg(F.sort_array(F.collect_list(F.struct("slot", "text"))).alias("t"))
    return cut(reference.join(found, F.xxhash64("host") == F.col("_h")).select("host", "reference", F.col("t.slot").alias("slots"), F.col("t.text").alias("texts")))


def with_hosts(rows: DataFrame, hosts: DataFrame, spread: Column, how: str = "inner") -> DataFrame:
    """rows joined with hosts(host, reference, ..) by host: broadcast once the bytes have been added up, beyond the
    bound joined under a salt that ``spread`` deals, so that a host of very many rows is many keys."""
    weight = F.length("host") + F.length("reference") + (12 * F.size("slots") if "slots" in hosts.columns else F.lit(0))
    named = hosts.withColumnRenamed("host", "_w")
    if (hosts.agg(F.sum(weight)).first()[0] or 0) <= BROADCAST_BYTES:
        return rows.join(F.broadcast(named), F.col("host") == F.col("_w"), how).drop("_w")
    named = named.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    rows = rows.withColumn("_salt", F.pmod(F.xxhash64(spread), F.lit(SALTS)).cast("int"))
    return rows.join(named, (F.col("host") == F.col("_w")) & (F.col("_salt") == F.col("_s")), how).drop("_w", "_s", "_salt")


def _blocks(root: Node, skip: set[int], names: bool = True) -> list[str]:
    region = main_region(root, skip, names)
    if region is root:  # the head of an article may hold its title, that of a page does not
        skip = skip | {id(n) for n in nodes_of(root, names) if n.tag == "header"}
    return walk_text(region, skip, names)


def main_text(page: str, reference: str | None = None, slots: list[int] | None = None, texts: list[int] | None = None) -> str:
    """Main text of one page under its host's wrapper, if it has one."""
    root = parse(page)
    skip: set[int] = set()
    if reference and slots:
        shape, members = fold(root)
        value, _ = values_of(root)
        mine = {theirs: i for i, theirs in tree_match(shape, read(reference))}
        skip = {id(n) for s, v in zip(slots, texts, strict=True) if s in mine for n in members[mine[s]] if value.get(id(n)) == v}
    # names, and then the template, are not believed where they would leave nothing
    return "\n".join(_blocks(root, skip) or skip and _blocks(root, set()) or _blocks(root, set(), names=False))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """One row per page: page_id, url, text, n_chars."""
    wrappers = induce(pages, url_col, html_col)
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("_html"), host_of(F.col(url_col)).alias("host"))
    joined = with_hosts(rows, wrappers, F.struct("url", "page_id"), "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [main_text(h or "", *wrapper) for h, *wrapper in zip(*(b.column(c).to_pylist() for c in ("_html", "reference", "slots", "texts")), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column("page_id"), b.column("url"), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return joined.select("page_id", "url", "_html", "reference", "slots", "texts").mapInArrow(run, "page_id long, url string, text string, n_chars long")
