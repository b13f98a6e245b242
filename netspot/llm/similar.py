"""Near-duplicates by the Jaccard similarity of word shingles, exact, on top of SimHash links.

No number of SimHash bits stands for a similarity: pairs at 0.8 lie anywhere from no bit to more than twenty, so a
threshold of bits loses some of them. SimHash by anchors (:mod:`netspot.llm.simhash`) joins what is close in bits, each
link verified on the whole sets. The rest comes from shared shingles. All shingles have one order, the same for every
document. Of n shingles the first n - ceil(0.8 n) + 1 are a document's prefix; two documents with a similarity of at
least 0.8 have a shingle in common that is in both prefixes, and the first such shingle stands early enough in both to
leave room for the overlap they need. So the order only decides what that costs: shingles that a part of the documents
shows to be common come last, by how common.

Documents with equal sets are one node from the start. Then each node is compared with what SimHash links it to and with
one node more: of each of its shingles the node that has it first, and of these the one met most often. That joins a
large group of copies through its original, without its pairs. Last come all pairs that share a shingle, may be
similar and have no link to one node in common, so that none is lost.

Null and blank texts have no shingle and are alike. Texts shorter than a shingle are one shingle. Very long texts have long
prefixes. Repeated rows are one node. Ties go to the smallest id, then file and place. An empty table stays empty, and extra
columns of any name are kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.llm import simhash
from netspot.llm.common import ROW, cut, packed_rows, row_key, settled, texts_of, unpacked
from netspot.llm.simhash import components
from netspot.shipping import ship

#: Production parameters of the stage; the similarity is a fraction.
SHINGLE = 5
SIMILARITY = (4, 5)

ONE_IN = 8  # documents that show which shingles are common; bears on the order only, never on the result
COMMON = 3
MOST_COMMON = 500_000  # shingles with a place of their own in the order
CACHED = 500
BROADCAST_NODES = 500_000  # to be verified; beyond that they are joined
CROWDED = 20_000  # nodes at one shingle from which they are dealt to a grid of tasks
PLACE_BITS = 31  # of a packed number: the place in the prefix; above it the number of shingles


def pieces(batches: Iterator[pa.RecordBatch], rows: int = 64) -> Iterator[pa.RecordBatch]:
    """The same rows a few at a time, so that texts and what is made of them take little room."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def hashes_of(text: str, size: int = SHINGLE) -> np.ndarray:
    """Hashes of all shingles, in order, repeats included."""
    words = text.encode().lower().split()  # of bytes: only A-Z change, and only the six ASCII separators split
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    ends = [e + i for i, e in enumerate(accumulate(map(len, words)))]
    starts = [0, *(e + 1 for e in ends[:-1])]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], simhash.SEED) for a, b in zip(starts, ends[size - 1 :] or ends[-1:], strict=False)), np.uint64)


def shingles(text: str, size: int = SHINGLE) -> np.ndarray:
    """Hashes of the distinct shingles, sorted."""
    return np.unique(hashes_of(text, size).view(np.int64))


def common_shingles(docs: DataFrame, text_col: str, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of common shingles and their counts in a part of the documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches):
            sets = [shingles(t, size) for t in texts_of(b, "text")]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *sets]))], ["h"])

    part = docs.select(row_key(docs).alias("row"), F.col(text_col).alias("text")).filter(F.pmod(F.xxhash64("row"), F.lit(ONE_IN)) == 0).select("text")
    counted = part.mapInArrow(run, "h long").groupBy("h").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= COMMON)
    found = counted.orderBy(F.col("n").desc(), "h").limit(MOST_COMMON).toPandas().sort_values("h")
    return found["h"].to_numpy(np.int64), found["n"].to_numpy(np.int64)


def prefix(hashes: np.ndarray, common: tuple[np.ndarray, np.ndarray], similarity: tuple[int, int] = SIMILARITY) -> np.ndarray:
    """The first shingles, rare ones before common ones; one of them is shared with every similar document's prefix."""
    if not len(hashes):
        return hashes
    known, counts = common
    rank = np.zeros(len(hashes), np.int64)
    if len(known):
        at = np.minimum(np.searchsorted(known, hashes), len(known) - 1)
        rank = np.where(known[at] == hashes, counts[at], 0)
    return hashes[np.lexsort((hashes, rank))[: len(hashes) - -(-similarity[0] * len(hashes) // similarity[1]) + 1]]


def _marked(docs: DataFrame, id_col: str, text_col: str, size: int, similarity: tuple[int, int]) -> DataFrame:
    """row, doc_id, key (of the set), fp (SimHash), n (shingles) and prefix."""
    shared = docs.sparkSession.sparkContext.broadcast(common_shingles(docs, text_col, size))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches):
            every = [hashes_of(t, size) for t in texts_of(b, "text")]
            sets = [np.unique(h.view(np.int64)) for h in every]
            keys = [xxhash.xxh3_128_digest(s.tobytes()) for s in sets]
            fps = np.array([simhash.majority(h) for h in every], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [b.column("row"), b.column("doc_id"), pa.array(keys, pa.binary()), pa.array(fps), pa.array([len(s) for s in sets], pa.int64()), pa.array([prefix(s, shared.value, similarity) for s in sets], pa.list_(pa.int64()))],
                ["row", "doc_id", "key", "fp", "n", "prefix"],
            )

    rows = docs.select(row_key(docs).alias("row"), F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"{ROW}, doc_id long, key binary, fp long, n long, prefix array<long>")


def needed(x, y, similarity: tuple[int, int]):
    """Shared shingles that sets of these sizes need: least whole number from s (x + y) / (1 + s); for columns and arrays."""
    up, down = similarity
    return F.floor((F.lit(up) * (x + y) + F.lit(up + down - 1)) / F.lit(up + down)) if isinstance(x, Column) else -(-up * (x + y) // (up + down))


def _n(packed):
    return F.shiftright(packed, PLACE_BITS) if isinstance(packed, Column) else packed >> PLACE_BITS


def _place(packed):
    return packed.bitwiseAND(F.lit((1 << PLACE_BITS) - 1)) if isinstance(packed, Column) else packed & ((1 << PLACE_BITS) - 1)


def may_be_similar(x, y, similarity: tuple[int, int]):
    """Whether sets that share this shingle, packed as size and place in the prefix, have room for the overlap they need, taking the
    shingle as their first common one; it then holds for the sizes too."""
    room = needed(_n(x), _n(y), similarity)
    return (_n(x) - _place(x) >= room) & (_n(y) - _place(y) >= room)


def _runs(batches: Iterator[pa.RecordBatch], columns: tuple[str, ...]) -> Iterator[tuple[list[np.ndarray], np.ndarray]]:
    """Rows sorted by the first column as arrays of whole runs of it, with where each run begins, and the end."""
    rest: list[list[np.ndarray]] = []
    for b in batches:
        now = [b.column(c).to_numpy(zero_copy_only=False) for c in columns]
        if not len(now[0]):
            continue
        rest.append(now)
        last = int(np.searchsorted(now[0], now[0][-1]))  # the last run may go on
        if last == 0 and rest[0][0][0] == now[0][0]:
            continue
        whole = [np.concatenate(x) for x in zip(*rest, strict=True)]
        end = len(whole[0]) - len(now[0]) + last
        rest = [[x[end:] for x in whole]]
        if end:
            yield [x[:end] for x in whole], np.concatenate([[0], np.flatnonzero(np.diff(whole[0][:end])) + 1, [end]])
    if rest:
        whole = [np.concatenate(x) for x in zip(*rest, strict=True)]
        yield whole, np.concatenate([[0], np.flatnonzero(np.diff(whole[0])) + 1, [len(whole[0])]])


def _across(similarity: tuple[int, int], budget: int = 1 << 22):
    """Pairs at one shingle (or cell of its grid) that are in different components and may be similar."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (_, left, node, packed, root), start in _runs(batches, ("cell", "left", "node", "packed", "root")):
            for a, b in zip(start[:-1], start[1:], strict=True):
                one, side, what, top = node[a:b], left[a:b].astype(bool), packed[a:b], root[a:b]
                rows, others = np.flatnonzero(side), slice(None)
                step = max(1, budget // len(one))
                for at in range(0, len(rows), step):
                    some = rows[at : at + step]
                    x, y = np.nonzero((top[some, None] != top[None, others]) & may_be_similar(what[some, None], what[None, others], similarity))
                    if len(x):
                        p, q = one[some[x]], one[y]
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q))], ["a", "b"])

    return run


def _verified(docs: DataFrame, nodes: DataFrame, pairs: DataFrame, text_col: str, size: int, similarity: tuple[int, int]) -> DataFrame:
    """The pairs (a, b) of nodes whose sets are similar; nodes(node, row) says where their texts are."""
    named = pairs.select(F.col("a").alias("_k")).union(pairs.select(F.col("b").alias("_k"))).distinct()
    asked = cut(nodes.select("node", "row").join(named, F.col("node") == F.col("_k"), "left_semi").select("node", F.col("row").alias("_row")))
    asked = F.broadcast(asked) if asked.count() <= BROADCAST_NODES else asked
    texts = docs.select(row_key(docs).alias("row"), F.col(text_col).alias("text")).join(asked, F.col("row") == F.col("_row"))
    texts = cut(texts.select("node", F.encode(F.coalesce("text", F.lit("")), "utf-8").alias("text")))
    up, down = similarity

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[int, np.ndarray] = {}

        def set_of(node: int, text: bytes) -> np.ndarray:
            if node not in known:
                if len(known) >= CACHED:
                    known.clear()
                known[node] = shingles(text.decode(), size)
            return known[node]

        for batch in pieces(batches):
            out = []
            for a, b, x, y in zip(*(batch.column(c).to_pylist() for c in ("a", "b", "text_a", "text_b")), strict=True):
                x, y = set_of(a, x), set_of(b, y)
                both = len(np.intersect1d(x, y, assume_unique=True))
                if down * both >= up * (len(x) + len(y) - both):
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in out], pa.int64()), pa.array([p[1] for p in out], pa.int64())], ["a", "b"])

    one = pairs.join(texts.select(F.col("node").alias("_a"), F.col("text").alias("text_a")), F.col("a") == F.col("_a"))
    both = one.join(texts.select(F.col("node").alias("_b"), F.col("text").alias("text_b")), F.col("b") == F.col("_b"))
    return cut(both.select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long"))


def _without(pairs: DataFrame, seen: DataFrame) -> DataFrame:
    seen = seen.select(F.col("a").alias("_a"), F.col("b").alias("_b"))
    return pairs.join(seen, (F.col("a") == F.col("_a")) & (F.col("b") == F.col("_b")), "left_anti")


def _best_partner(rows: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """(a, b): for each node one other, the centre that is met at most of its shingles. A shingle's centre is the node in whose prefix it
    stands first: rare shingles come first, so that is one with little of its own."""
    first = F.struct(_place(F.col("packed")).alias("s"), F.xxhash64("node").alias("o"), "node", "packed")
    centre = cut(rows.groupBy("h").agg(F.min(first).alias("c")).select(F.col("h").alias("_h"), "c"))  # written: a shingle of very many is then split in the join
    met = rows.join(centre, F.col("h") == F.col("_h")).filter((F.col("node") != F.col("c.node")) & may_be_similar(F.col("packed"), F.col("c.packed"), similarity))
    counted = met.groupBy("node", F.col("c.node").alias("to")).agg(F.count(F.lit(1)).alias("n"))
    best = counted.groupBy("node").agg(F.max(F.struct("n", F.xxhash64("to").alias("o"), "to")).alias("m"))
    return best.select(F.least("node", "m.to").alias("a"), F.greatest("node", "m.to").alias("b"))


def _labels(links: DataFrame) -> DataFrame:
    """(node, root): the node with most links among each node and its neighbours. Nodes of one label are in one component; not the other
    way round, which takes more rounds than it saves pairs."""
    both = links.select(F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("b").alias("y")), F.struct(F.col("b").alias("x"), F.col("a").alias("y")))).alias("e")).select("e.x", "e.y")
    degree = cut(both.groupBy("x").agg(F.count(F.lit(1)).alias("n")))
    near = both.join(degree.select(F.col("x").alias("_y"), "n"), F.col("y") == F.col("_y")).select("x", "y", "n")
    own = degree.select("x", F.col("x").alias("y"), "n")
    return near.unionByName(own).groupBy(F.col("x").alias("node")).agg(F.max(F.struct("n", "y")).alias("m")).select("node", F.col("m.y").alias("root"))


def _rest(rows: DataFrame, links: DataFrame, similarity: tuple[int, int]) -> DataFrame:
    """(a, b): all pairs at a shingle that have different labels and may be similar. A shingle that very many share is dealt to a grid of
    cells in which every pair meets."""
    labels = _labels(links).select(F.col("node").alias("_n"), F.col("root").alias("_root"))
    placed = cut(rows.join(labels, F.col("node") == F.col("_n"), "left").select("h", "node", "packed", F.coalesce("_root", "node").alias("root")))
    mixed = placed.groupBy(F.col("h").alias("_h")).agg(F.min("root").alias("_low"), F.max("root").alias("_high"), F.count(F.lit(1)).alias("size")).filter("_low <> _high")
    open_ = placed.join(cut(mixed.select("_h", "size")), F.col("h") == F.col("_h"))
    side = F.ceil(F.col("size") / CROWDED).cast("int")
    mine = F.pmod(F.xxhash64("node"), side).cast("int")
    others = F.sequence(F.lit(0), side - 1)
    as_left = F.transform(others, lambda k: F.struct(F.xxhash64("h", mine, k).alias("cell"), F.lit(1).alias("left")))
    as_right = F.transform(F.filter(others, lambda k: k != mine), lambda k: F.struct(F.xxhash64("h", k, mine).alias("cell"), F.lit(0).alias("left")))
    dealt = open_.select(F.explode(F.concat(as_left, as_right)).alias("c"), "node", "packed", "root").select("c.cell", "c.left", "node", "packed", "root")
    return dealt.repartition("cell").sortWithinPartitions("cell").mapInArrow(_across(similarity), "a long, b long").distinct()


def similar_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, similarity: tuple[int, int] = SIMILARITY) -> DataFrame:
    """One row per document: row, doc_id, component_id (the smallest id reachable) and keeper (that document's row)."""
    ship(docs.sparkSession)
    docs = settled(docs)
    marked = cut(_marked(docs, id_col, text_col, size, similarity))
    rep = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    nodes = cut(marked.groupBy("key", "fp").agg(F.min(rep).alias("rep")).groupBy("key").agg(F.min("rep").alias("rep"), F.min_by("fp", "rep").alias("fp")))
    nodes = cut(nodes.select(F.monotonically_increasing_id().alias("node"), "key", "fp", "rep", F.col("rep.row").alias("row")))
    own = marked.select("row", "n", "prefix").join(nodes.select("node", F.col("row").alias("_row")), F.col("row") == F.col("_row"))
    at = own.select(F.posexplode("prefix").alias("place", "h"), "node", "n").select("h", "node", F.shiftleft("n", PLACE_BITS).bitwiseOR(F.col("place").cast("long")).alias("packed"))
    rows = cut(_repeated(at))

    tried = cut(_by_fingerprint(nodes).unionByName(_best_partner(rows, similarity)).distinct())
    links = _verified(docs, nodes, tried, text_col, size, similarity)
    pairs = cut(_without(_rest(rows, links, similarity), tried))
    roots = cut(components(links.unionByName(_verified(docs, nodes, pairs, text_col, size, similarity))))

    joined = nodes.join(roots.withColumnRenamed("node", "_n"), F.col("node") == F.col("_n"), "left").select("key", "rep", F.coalesce("root", "node").alias("root"))
    low = cut(joined.groupBy(F.col("root").alias("_root")).agg(F.min("rep").alias("low")))
    final = joined.join(low, F.col("root") == F.col("_root")).select(F.col("key").alias("_key"), F.col("low.doc_id").alias("component_id"), F.col("low.row").alias("keeper"))
    return marked.select("row", "doc_id", "key").join(final, F.col("key") == F.col("_key")).select("row", "doc_id", "component_id", "keeper")


def _repeated(at: DataFrame) -> DataFrame:
    """The rows of shingles that more than one node has in its prefix. Rows of one shingle stand together; a row is kept by what stands
    beside it, so a shingle of very many nodes needs no room."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.RecordBatch | None = None
        before = None  # the shingle of the last row but one

        def kept(batch: pa.RecordBatch, after) -> pa.RecordBatch:
            h = batch.column("h").to_numpy()
            same = h[1:] == h[:-1]
            return batch.filter(pa.array(np.concatenate([[before is not None and h[0] == before], same]) | np.concatenate([same, [after is not None and h[-1] == after]])))

        for b in batches:
            if not b.num_rows:
                continue
            if held is not None:
                yield kept(held, b.column("h")[0].as_py())
                before = held.column("h")[-1].as_py()
            held = b
        if held is not None:
            yield kept(held, None)

    return at.repartition("h").sortWithinPartitions("h").mapInArrow(run, "h long, node long, packed long")


def _by_fingerprint(nodes: DataFrame) -> DataFrame:
    """(a, b): links between nodes of one fingerprint, or of fingerprints that SimHash's anchors join."""
    first = cut(nodes.groupBy("fp").agg(F.min("node").alias("first")))
    equal = nodes.join(first.withColumnRenamed("fp", "_fp"), F.col("fp") == F.col("_fp")).filter("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    near = simhash.near_links(first.select("fp"), simhash.choose_plan(first.count()))
    end = lambda c: first.select(F.col("fp").alias(f"_{c}"), F.col("first").alias(f"to_{c}"))
    near = near.join(end("a"), F.col("a") == F.col("_a")).join(end("b"), F.col("b") == F.col("_b")).select(F.least("to_a", "to_b").alias("a"), F.greatest("to_a", "to_b").alias("b"))
    return equal.unionByName(near)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SHINGLE, similarity: tuple[int, int] = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each group: that of the smallest id, the first one if ids repeat."""
    docs = settled(docs)
    kept = similar_groups(docs, id_col, text_col, size, similarity).filter("row = keeper").select(F.col("row").alias("_row"))
    return unpacked(packed_rows(docs).join(kept, F.col("row") == F.col("_row"), "left_semi"), docs.columns)
