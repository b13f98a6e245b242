"""SimHash near-duplicates by anchor-point covering.

Fingerprints have 64 bits and link at up to four differing bits. A binary linear code serves as the anchors:
every word lies within the code's covering radius R of an anchor, its home. If x and y differ in up to t of
the code's bits, y lies within R + t of x's home. So each fingerprint goes once as home to its own anchor and
is replicated to all anchors within R + t, and fingerprints are compared only at common anchors.

A code over all 64 bits would need thousands of replicas, so the bits are cut into blocks and a code covers a
union of some of them: among m blocks, some s hold few of the four differences (t is what the worst case
leaves). Codes are products of perfect codes (Golay 23, Hamming 31, 15, 7) and free bits. Plans differ in
replicas and in how finely they separate; :func:`choose_plan` takes the cheapest one that keeps the expected
comparisons per fingerprint low. Every plan finds every link.

Equal fingerprints are one node from the start. At an anchor, links are found by popcounts of whole blocks
and only a spanning forest leaves it, never all pairs. An anchor that is home to many fingerprints is cut into
a grid of cells, so no task holds it whole. Components follow by alternating star contractions, each round
written to the checkpoint folder.

A null or empty text, or one of separators only, has fingerprint zero and is linked like any other. A null id
never becomes a component's id unless all its ids are null. Repeated rows get equal results. Very long texts are
hashed whole, an empty table gives an empty result, and extra columns of any name are not looked at or, by
``keep_one``, kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import accumulate, combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netspot.llm.common import ROW, cut, packed_rows, row_key, settled, texts_of, unpacked
from netspot.shipping import ship

BITS = 64
SHINGLE = 4
THRESHOLD = 4
SEED = 42
ALL = (1 << BITS) - 1
CROWDED = 20_000  # fingerprints at home at one anchor from which it is cut into cells


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """Majority bits of the hashes of all shingles, repeats included."""
    words = text.encode().lower().split()  # of bytes: only A-Z change, and only the six ASCII separators split
    if not words:
        return 0
    joined = b" ".join(words)
    ends = [e + i for i, e in enumerate(accumulate(map(len, words)))]
    starts = [0, *(e + 1 for e in ends[:-1])]
    digest = xxhash.xxh64_intdigest
    return majority(np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, ends[shingle - 1 :] or ends[-1:], strict=False)), np.uint64))


def majority(hashes: np.ndarray) -> int:
    """The bits that more than half of the hashes have set."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.uint64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """row (place in the input), doc_id and ``fp``, the fingerprint as a signed 64-bit integer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = np.array([fingerprint(t) for t in texts_of(b, "text")], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column("row"), b.column("doc_id"), pa.array(fps)], ["row", "doc_id", "fp"])

    docs = settled(docs)
    ship(docs.sparkSession)
    rows = docs.select(row_key(docs).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"{ROW}, doc_id long, fp long")


#: Fixed value: generator polynomial of the perfect Golay code of length 23.
GOLAY = 0b101011100011


def _check_columns(kind: str, n: int) -> list[int]:
    """Syndrome of each single bit."""
    if kind == "hamming":
        return list(range(1, n + 1))
    out = []
    for i in range(n):  # remainder of x^i by the generator
        r = 1 << i
        for b in range(i, 10, -1):
            if r >> b & 1:
                r ^= GOLAY << (b - 11)
        out.append(r)
    return out


PARTS = {"golay23": ("golay", 23, 11, 3), "hamming31": ("hamming", 31, 5, 1), "hamming15": ("hamming", 15, 4, 1), "hamming7": ("hamming", 7, 3, 1)}


@dataclass(frozen=True)
class Code:
    """Product of perfect codes on the lowest bits and free bits above."""

    length: int
    parts: tuple[str, ...]
    slack: int  # differences that the code's bits may hold

    @property
    def radius(self) -> int:
        return sum(PARTS[p][3] for p in self.parts)

    @property
    def checks(self) -> int:
        return sum(PARTS[p][2] for p in self.parts)

    def columns(self) -> np.ndarray:
        out, shift = [], 0
        for p in self.parts:
            kind, n, r, _ = PARTS[p]
            out += [c << shift for c in _check_columns(kind, n)]
            shift += r
        return np.array(out + [0] * (self.length - len(out)), np.int64)

    @property
    def replicas(self) -> float:
        total, term = 0, 1
        for w in range(self.radius + self.slack + 1):
            total, term = total + term, term * (self.length - w) // (w + 1)
        return total / 2**self.checks

    @property
    def spread(self) -> float:
        """Share of all fingerprints that one meets at its home."""
        return self.replicas / 2.0 ** (self.length - self.checks)


@lru_cache(maxsize=4)
def _cosets(code: Code) -> tuple[np.ndarray, np.ndarray]:
    """All error patterns of weight up to R + t, lightest first within each syndrome; where each syndrome's begin."""
    columns = code.columns()
    layers = [(np.zeros(1, np.int64), np.zeros(1, np.int64), np.full(1, -1))]
    for _ in range(code.radius + code.slack):
        pattern, syndrome, last = layers[-1]
        grown = [(pattern[m] | (1 << b), syndrome[m] ^ columns[b], np.full(m.sum(), b)) for b in range(code.length) for m in [last < b] if m.any()]
        layers.append(tuple(np.concatenate(x) for x in zip(*grown, strict=True)))
    pattern, syndrome = (np.concatenate([x[i] for x in layers]) for i in (0, 1))
    order = np.argsort(syndrome, kind="stable")
    return pattern[order], np.searchsorted(syndrome[order], np.arange(2**code.checks + 1))


@dataclass(frozen=True)
class Plan:
    """Which bit blocks (as pairs of first bit and width) each code covers."""

    name: str
    views: tuple[tuple[tuple[tuple[int, int], ...], Code], ...]

    @property
    def replicas(self) -> float:
        return sum(c.replicas + 1 for _, c in self.views)

    @property
    def spread(self) -> float:
        return sum(c.spread for _, c in self.views)


def _plan(name: str, widths: tuple[int, ...], chosen: int, parts: tuple[tuple[str, ...], ...]) -> Plan:
    """Views on all unions of ``chosen`` blocks. Worst case: the differences sit one by one in different blocks, or evenly."""
    m, at = len(widths), [0, *accumulate(widths)]
    blocks = [(at[i], widths[i]) for i in range(m)]
    even, left = divmod(THRESHOLD, m)
    fullest = [even] * (m - left) + [even + 1] * left  # the most that the emptiest blocks can be made to hold
    slack = sum(fullest[:chosen])
    views = []
    for i, some in enumerate(combinations(blocks, chosen)):
        views.append((some, Code(sum(w for _, w in some), parts[i % len(parts)], slack)))
    return Plan(name, tuple(views))


PLANS = (
    _plan("thirds", (23, 23, 18), 1, (("golay23",), ("golay23",), ("hamming15",))),
    _plan("halves", (32, 32), 1, (("golay23", "hamming7"),)),
    _plan("pairs of fifths", (13, 13, 13, 13, 12), 2, (("hamming15",),)),
    _plan("pairs of thirds", (22, 21, 21), 2, (("golay23", "hamming15"),)),
    _plan("threes of sixths", (11, 11, 11, 11, 10, 10), 3, (("hamming15", "hamming15"),)),
    # enough blocks that some hold no difference: every word of theirs is an anchor, of radius 0; up to 1e10 and 1e11 fingerprints
    _plan("threes of sevenths", (10, 9, 9, 9, 9, 9, 9), 3, ((),)),
    _plan("fours of eighths", (8,) * 8, 4, ((),)),
)


def choose_plan(n_fingerprints: int, comparisons: int = 2_000) -> Plan:
    """The plan with the fewest replicas that meets the expected comparisons per fingerprint, else the finest one."""
    fit = [p for p in PLANS if p.spread * n_fingerprints <= comparisons]
    return min(fit, key=lambda p: p.replicas) if fit else min(PLANS, key=lambda p: p.spread)


def _bits(fps: np.ndarray, blocks: tuple[tuple[int, int], ...]) -> np.ndarray:
    out, shift = np.zeros(len(fps), np.uint64), 0
    for first, width in blocks:
        out |= ((fps >> np.uint64(first)) & np.uint64((1 << width) - 1)) << np.uint64(shift)
        shift += width
    return out.astype(np.int64)


def _syndromes(words: np.ndarray, columns: np.ndarray) -> np.ndarray:
    out = np.zeros(len(words), np.int64)
    for b, c in enumerate(columns):
        if c:
            out ^= np.where(words >> b & 1, c, 0)
    return out


def replicate(nodes: DataFrame, plan: Plan, homes_only: bool = False) -> DataFrame:
    """nodes(fp) -> (anchor, fp, home): each fingerprint at its home and, unless homes_only, at every anchor within R + t."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = b.column("fp").to_numpy(zero_copy_only=False).view(np.uint64)
            for v, (blocks, code) in enumerate(plan.views):
                errors, begin = _cosets(code)
                step = max(1, int(2**20 // (code.replicas + 1)))
                for at in range(0, len(fps), step):
                    some = fps[at : at + step]
                    words = _bits(some, blocks)
                    s = _syndromes(words, code.columns())
                    first = begin[s]
                    count = np.ones(len(some), np.int64) if homes_only else begin[s + 1] - first
                    row = np.repeat(np.arange(len(some)), count)
                    place = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
                    anchor = words[row] ^ errors[first[row] + place] | v << 48
                    yield pa.RecordBatch.from_arrays([pa.array(anchor), pa.array(some[row].view(np.int64)), pa.array(place == 0)], ["anchor", "fp", "home"])

    ship(nodes.sparkSession)
    return nodes.select("fp").mapInArrow(run, "anchor long, fp long, home boolean")


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest row that each of n rows is linked to, by the links a-b."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        while (label[label] != label).any():
            label = label[label]
        differ = label[a] != label[b]
        a, b = a[differ], b[differ]
    return label


def _links(start: np.ndarray, fps: np.ndarray, home: np.ndarray, budget: int = 1 << 21) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links within runs of rows at one anchor; start: where each run begins, and the end."""
    out_a, out_b = [], []
    order = np.lexsort((~home, np.repeat(np.arange(len(start) - 1), np.diff(start))))
    fps, homes = fps[order], np.add.reduceat(home.astype(np.int64), start[:-1])
    size = np.diff(start)
    work = homes * size
    for r in np.flatnonzero(work > budget):  # by blocks of homes
        here = fps[start[r] : start[r + 1]]
        label = np.arange(len(here))
        step = max(1, budget // len(here))
        for at in range(0, homes[r], step):
            x, y = np.nonzero(np.bitwise_count(here[at : min(at + step, homes[r]), None] ^ here[None, :]) <= THRESHOLD)
            a, b = label[x + at], label[y]
            differ = a != b
            label = _forest(len(here), a[differ], b[differ])[label]
        moved = np.flatnonzero(label != np.arange(len(here)))
        out_a.append(here[moved])
        out_b.append(here[label[moved]])
    useful = np.flatnonzero((work <= budget) & (homes > 0) & (size > 1))  # the others many runs at once
    group = np.cumsum(work[useful]) // budget
    for g in np.unique(group):
        runs = useful[group == g]
        h, n = homes[runs], size[runs]
        pairs = np.repeat(np.arange(len(runs)), h * n)
        k = np.arange(len(pairs)) - np.repeat(np.cumsum(h * n) - h * n, h * n)
        a, b = start[runs][pairs] + k // n[pairs], start[runs][pairs] + k % n[pairs]
        near = (a != b) & (np.bitwise_count(fps[a] ^ fps[b]) <= THRESHOLD)
        a, b = a[near], b[near]
        if len(a):
            rows, index = np.unique(np.concatenate([a, b]), return_inverse=True)
            label = _forest(len(rows), index[: len(a)], index[len(a) :])
            moved = np.flatnonzero(label != np.arange(len(rows)))
            out_a.append(fps[rows[moved]])
            out_b.append(fps[rows[label[moved]]])
    none = np.zeros(0, np.uint64)
    return np.concatenate([none, *out_a]), np.concatenate([none, *out_b])


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by anchor and cell -> links; a run may reach over batches."""
    rest: list[list[np.ndarray]] = [[], [], [], []]

    def emit(parts: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        anchor, cell, fps, home = parts
        if len(anchor):
            new = np.flatnonzero((np.diff(anchor) != 0) | (np.diff(cell) != 0)) + 1
            a, b = _links(np.concatenate([[0], new, [len(anchor)]]), fps.view(np.uint64), home)
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])

    for batch in batches:
        now = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("anchor", "cell", "fp", "home")]
        if not len(now[0]):
            continue
        same = (now[0] == now[0][-1]) & (now[1] == now[1][-1])
        last = len(same) - int(np.argmin(same[::-1])) if not same.all() else 0
        if last == 0 and rest[0] and (rest[0][-1][-1] != now[0][0] or rest[1][-1][-1] != now[1][0]):
            yield from emit([np.concatenate(r) for r in rest])
            rest = [[x] for x in now]
        elif last == 0:
            for r, x in zip(rest, now, strict=True):
                r.append(x)
        else:
            yield from emit([np.concatenate([*r, x[:last]]) for r, x in zip(rest, now, strict=True)])
            rest = [[x[last:]] for x in now]
    if rest[0]:
        yield from emit([np.concatenate(r) for r in rest])


def near_links(nodes: DataFrame, plan: Plan, crowded: int = CROWDED) -> DataFrame:
    """Links (a, b) between distinct fingerprints; they connect exactly what lies within the threshold."""
    busy = cut(replicate(nodes, plan, homes_only=True).groupBy("anchor").count().filter(F.col("count") > crowded))
    rows = replicate(nodes, plan)
    if busy.isEmpty():
        rows = rows.withColumn("cell", F.lit(0))
    else:
        # crowded anchors: homes and visitors are each dealt to sides of a grid, and every pair shares one cell
        sides = busy.select(F.col("anchor").alias("_a"), F.ceil(F.col("count") / crowded).cast("int").alias("_side"))
        rows = rows.join(sides, F.col("anchor") == F.col("_a"), "left").withColumn("_side", F.coalesce("_side", F.lit(1)))
        mine = F.pmod(F.xxhash64("fp"), F.col("_side")).cast("int")
        others = F.sequence(F.lit(0), F.col("_side") - 1)
        as_visitor = F.transform(others, lambda k: F.struct((k * F.col("_side") + mine).alias("cell"), F.lit(False).alias("home")))
        as_home = F.transform(others, lambda k: F.struct((mine * F.col("_side") + k).alias("cell"), F.lit(True).alias("home")))
        both = F.when(F.col("_side") == 1, F.array(F.struct(F.lit(0).alias("cell"), F.col("home").alias("home")))).when(F.col("home"), F.concat(as_home, as_visitor)).otherwise(as_visitor)
        rows = rows.select("anchor", "fp", F.explode(both).alias("c")).select("anchor", F.col("c.cell").alias("cell"), "fp", F.col("c.home").alias("home"))
    dealt = rows.select("anchor", "cell", "fp", "home").repartition("anchor", "cell").sortWithinPartitions("anchor", "cell")
    return dealt.mapInArrow(_compare, "a long, b long").distinct()


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """links(a, b) -> (node, root): alternating star contractions until every node points at its component's smallest."""
    edges = cut(links.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    if edges.isEmpty():
        return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    last = None
    for _ in range(max_rounds):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # the minima are written before they are joined: each side has an exchange, and a node with very many links is split
        low = cut(both.groupBy(F.col("u").alias("c")).agg(F.least(F.min("v"), F.first("u")).alias("m")))
        large = both.filter("v > u").join(low, F.col("u") == F.col("c")).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()
        low = cut(large.groupBy(F.col("u").alias("c")).agg(F.min("v").alias("m")))
        met = large.join(low, F.col("u") == F.col("c"))
        edges = cut(met.select(F.explode(F.array(F.struct(F.greatest("v", "m").alias("u"), F.least("v", "m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").filter("u <> v").distinct())
        state = edges.agg(F.count("u"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == last:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        last = state
    raise RuntimeError("star contractions did not settle")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", plan: Plan | None = None) -> DataFrame:
    """One row per document: row, doc_id, fp, component_id (the smallest id reachable) and keeper (that document's row)."""
    marked = cut(fingerprints(docs, id_col, text_col))
    nodes = cut(marked.groupBy("fp").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")).alias("rep")))
    plan = plan or choose_plan(nodes.count())
    roots = components(near_links(nodes, plan))
    joined = nodes.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "rep", F.coalesce("root", "fp").alias("root"))
    low = cut(joined.groupBy(F.col("root").alias("_root")).agg(F.min("rep").alias("low")))  # written: a root of very many is then split in the join
    final = joined.join(low, F.col("root") == F.col("_root")).select(F.col("fp").alias("_fp"), F.col("low.doc_id").alias("component_id"), F.col("low.row").alias("keeper"))
    return marked.join(final, F.col("fp") == F.col("_fp")).select("row", "doc_id", "fp", "component_id", "keeper")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each component: that of the smallest id, the first one if ids repeat."""
    docs = settled(docs)
    kept = near_duplicates(docs, id_col, text_col).filter("row = keeper").select(F.col("row").alias("_row"))
    return unpacked(packed_rows(docs).join(kept, F.col("row") == F.col("_row"), "left_semi"), docs.columns)
