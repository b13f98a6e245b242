"""Distances along the network up to a bound.

Three ways, equal in result: ``relax`` settles distances bucket by bucket with joins and minima and needs no memory
beyond a partition; ``broadcast`` sends the network to every task, behind a check of its size; ``cells`` gives each
task a connected part of the network with a margin as wide as the bound, and is what a network too large to broadcast gets.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.common import cut, once
from netspot.functions.kernels import Graph, concat_ranges
from netspot.model import BadInput, Network, check_events, check_network
from netspot.shipping import ship

MAX_EDGES, MAX_POSITIONS = 300_000, 5_000_000  # broadcast, and given to one cell, up to this size: about a quarter of a GB in each worker
MAX_ROUNDS = 2_000
MAX_DEALT = 4_000_000  # edges of a network that one task deals out by arrays, without positions: up to about a GB there
CELL_EDGES = 20_000
PAIRS = 1 << 19  # pairs of positions that a worker looks at together


class TooFar(RuntimeError):
    """A search takes more rounds, or a part of the network more room, than is allowed."""


def fits(net: Network, positions: DataFrame | None = None, max_edges: int = MAX_EDGES, max_positions: int = MAX_POSITIONS) -> bool:
    """Whether network and positions are small enough to be broadcast. An edge has at most its length plus one positions, so the
    edges alone often tell; only otherwise positions are counted."""
    n, places = net.edges.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.col("w") + 1), F.lit(0))).first()
    if n > max_edges:
        return False
    return positions is None or places <= max_positions or positions.count() <= max_positions


def columns(df: DataFrame, *names: str) -> list[np.ndarray]:
    table = df.select(*names).toArrow()
    if any(table.column(n).null_count for n in names):
        raise BadInput(f"a null in one of {', '.join(names)}")
    return [table.column(n).to_numpy() for n in names]


def graph_of(net: Network, positions: DataFrame | None = None) -> Graph:
    """Arrays of a network that :func:`fits`; raises BadInput where it breaks a rule of the model."""
    none = [np.zeros(0, np.int64)] * 3
    pos = none if positions is None else columns(positions, "edge_id", "offset", "mult")
    edges, locations = columns(net.edges, "edge_id", "p", "q", "w"), columns(net.locations, "loc_id")[0]
    ids, p, q, w = edges
    if (w <= 0).any() or (p == q).any() or len(np.unique(ids)) < len(ids):
        raise BadInput("an edge has no length, both ends at one location, or the id of another")
    if not np.isin(np.concatenate([p, q]), locations).all():
        raise BadInput("an edge ends at an unknown location")
    order = np.argsort(ids)
    at = np.searchsorted(ids[order], pos[0])
    if len(pos[0]) and ((at >= len(ids)).any() or (ids[order][at] != pos[0]).any() or (pos[1] < 0).any() or (pos[1] > w[order][at]).any()):
        raise BadInput("an event is on no known edge, or beyond its ends")
    return Graph.build(edges, pos, locations)


def shared_graph(net: Network, positions: DataFrame) -> Broadcast:
    """The broadcast arrays of network and positions: made once for positions that are written, so that sweeps share them."""
    known = getattr(positions, "_netspot_shared", None)
    if known is None or known[0] is not net:
        known = net, net.edges.sparkSession.sparkContext.broadcast(graph_of(net, positions))
        if getattr(positions, "_netspot_cut", False):
            positions._netspot_shared = known
    return known[1]


Rows = Callable[[Graph, np.ndarray], dict | Iterator[dict]]


def parts_made(out: dict | Iterator[dict]) -> Iterator[dict]:
    """What a kernel returns, at once or part by part."""
    yield from ([out] if isinstance(out, dict) else out)


def over_edges(net: Network, positions: DataFrame, kernel: Rows, schema: str, bound: int | None, plan: str = "auto", targets: DataFrame | None = None, n_cells: int | None = None, cells: DataFrame | None = None) -> DataFrame:
    """Runs ``kernel(graph, edges)``, which returns columns (or yields them part by part), for all edges (or those of ``targets(edge_id)``).

    ``broadcast``: the whole network in every task, edges dealt out. ``cells``: see :func:`by_cells`; needs a bound."""
    spark = ship(net.edges.sparkSession)
    names = [c.strip().split(" ")[0] for c in schema.split(",")]
    kinds = {"long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "int": pa.int32()}
    types = [kinds[c.strip().split(" ")[1]] for c in schema.split(",")]
    positions = once(positions)
    wanted = (targets or positions).select("edge_id").distinct()
    if plan == "auto":
        plan = "broadcast" if fits(net, positions) else "cells"
    if plan == "cells":
        if bound is None:
            raise TooFar("the network is too large to be broadcast, and without a largest radius its parts are no smaller")
        check_events(check_network(net), positions)
        return by_cells(net, positions, wanted, kernel, schema, names, bound, n_cells, cells)
    shared = shared_graph(net, positions)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            g = shared.value
            ids = np.sort(b.column("edge_id").to_numpy(zero_copy_only=False))
            for at in range(0, len(ids), 256):
                for out in parts_made(kernel(g, np.searchsorted(g.edge_ids, ids[at : at + 256]))):
                    yield pa.RecordBatch.from_arrays([pa.array(out[n], k) for n, k in zip(names, types, strict=True)], names)

    # neighbouring edges together, as they share searches
    parts = max(spark.sparkContext.defaultParallelism * 4, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return wanted.repartitionByRange(parts, "edge_id").mapInArrow(run, schema)


# ---- cells -----------------------------------------------------------------------------------------------------------


def coarsen(net: Network, most: int, coarse: int) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """Contracts neighbouring locations into clusters of up to ``most`` until no more than ``coarse`` links are left.

    Each round every cluster flips a coin; tails join the nearest head they are linked to, as far as it has room. Returns the
    links (a, b, w), the clusters (cell, size) and, for each round, where its clusters went (cell, into). Rounds shrink."""
    links = cut(net.edges.select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b"), "w").groupBy("a", "b").agg(F.min("w").alias("w")))
    sizes = cut(net.locations.select(F.col("loc_id").alias("cell"), F.lit(1).cast("long").alias("size")))
    went: list[DataFrame] = []
    idle = 0
    while links.count() > coarse and idle < 4 and len(went) < 64:
        head = lambda c, k=len(went): F.pmod(F.xxhash64(F.col(c), F.lit(k)), F.lit(2)) == 0
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"), "w"))
        asked = both.filter(~head("a") & head("b")).groupBy(F.col("a").alias("tail")).agg(F.min(F.struct("w", "b")).alias("m")).select("tail", F.col("m.b").alias("to"))
        size = lambda name: sizes.select(F.col("cell").alias(f"_{name}"), F.col("size").alias(name))
        asked = asked.join(size("small"), F.col("tail") == F.col("_small")).join(size("large"), F.col("to") == F.col("_large"))
        room = F.sum("small").over(W.partitionBy("to").orderBy("small", "tail").rowsBetween(W.unboundedPreceding, 0)) + F.col("large")
        joined = cut(asked.withColumn("_room", room).filter(F.col("_room") <= most).select("tail", "to"))
        idle = idle + 1 if joined.isEmpty() else 0
        into = cut(sizes.join(joined, F.col("cell") == F.col("tail"), "left").select("cell", "size", F.coalesce("to", "cell").alias("into")))
        went.append(into.select("cell", "into"))
        end = lambda c: into.select(F.col("cell").alias(f"_{c}"), F.col("into").alias(f"_to_{c}"))
        moved = links.join(end("a"), F.col("a") == F.col("_a")).join(end("b"), F.col("b") == F.col("_b")).filter(F.col("_to_a") != F.col("_to_b"))
        links = cut(moved.groupBy(F.least("_to_a", "_to_b").alias("a"), F.greatest("_to_a", "_to_b").alias("b")).agg(F.min("w").alias("w")))
        sizes = cut(into.groupBy(F.col("into").alias("cell")).agg(F.sum("size").alias("size")))
    return links, sizes, went


def grow(a: np.ndarray, b: np.ndarray, cells: np.ndarray, sizes: np.ndarray, target: int) -> np.ndarray:
    """Deals linked clusters to connected parts of about ``target`` locations; what is left over joins a neighbour or other leftovers."""
    place = {int(c): i for i, c in enumerate(cells)}
    near: list[list[int]] = [[] for _ in cells]
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        near[place[x]].append(place[y])
        near[place[y]].append(place[x])
    part = np.full(len(cells), -1)
    total: list[int] = []
    seeds = deque(range(len(cells)))
    while seeds:
        seed = seeds.popleft()
        if part[seed] >= 0:
            continue
        me, size, todo = len(total), 0, deque([seed])
        while todo and size < target:
            u = todo.popleft()
            if part[u] >= 0:
                continue
            part[u], size = me, size + int(sizes[u])
            todo.extend(v for v in near[u] if part[v] < 0)
        total.append(size)
        seeds.extendleft(v for v in todo if part[v] < 0)  # the next part begins beside this one
    beside: list[set[int]] = [set() for _ in total]
    for u, others in enumerate(near):
        beside[part[u]].update(part[others].tolist())
    return join_small(beside, total, target)[part]


def join_small(beside: list[set[int]], total: list[int], target: int) -> np.ndarray:
    """Small parts join a neighbour, or one another where they have none: where each part went."""
    total, into, loose = list(total), np.arange(len(total)), -1

    def root(k: int) -> int:
        while into[k] != k:
            k = int(into[k])
        return k

    for me in range(len(total)):
        if 2 * total[me] >= target or into[me] != me:
            continue
        near = {root(k) for k in beside[me]} - {me}
        other = min(near, key=lambda k: total[k]) if near else loose
        if other >= 0 and total[other] + total[me] <= 2 * target:
            into[me] = other
            total[other] += total[me]
            beside[other] |= beside[me]
        elif not near:
            loose = me
    return np.array([root(k) for k in range(len(total))], np.int64)


def grow_arrays(g: Graph, target: int) -> np.ndarray:
    """:func:`grow` for the locations themselves: each part grows a ring of neighbours at a time."""
    n = len(g.loc_ids)
    other, _ = g.csr()
    part, total, nexts, seed = np.full(n, -1), [], [], 0
    while True:
        while nexts and not len(nexts[-1]):
            nexts.pop()
        if nexts:  # the next part begins beside this one
            begin = nexts[-1][part[nexts[-1]] < 0]
            nexts[-1] = begin[1:]
            if not len(begin):
                continue
            ring = begin[:1]
        else:
            while seed < n and part[seed] >= 0:
                seed += 1
            if seed == n:
                break
            ring = np.array([seed])
        me, size = len(total), 0
        while len(ring) and size < target:
            some = ring[: target - size]
            part[some], size = me, size + len(some)
            counts = g.adj_start[some + 1] - g.adj_start[some]
            ring = np.unique(np.concatenate([ring[len(some) :], other[concat_ranges(g.adj_start[some], counts)]]))
            ring = ring[part[ring] < 0]
        total.append(size)
        nexts.append(ring)
    a, b = part[g.p], part[g.q]
    beside: list[set[int]] = [set() for _ in total]
    for x, y in np.unique(np.stack([a, b])[:, a != b], axis=1).T.tolist():
        beside[x].add(y)
        beside[y].add(x)
    return join_small(beside, total, target)[part]


def _in_one_task(df: DataFrame, kernel: Callable[[list[np.ndarray]], Iterator[dict]], schema: str) -> DataFrame:
    """Runs ``kernel(columns)`` on all rows, in an order that a repeated task finds again."""
    names = [c.strip().split(" ")[0] for c in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if held:
            rows = [np.concatenate([b.column(i).to_numpy(zero_copy_only=False) for b in held]) for i in range(held[0].num_columns)]
            held.clear()
            order = np.lexsort(rows[::-1])
            for out in kernel([c[order] for c in rows]):
                yield pa.RecordBatch.from_arrays([pa.array(out[n], pa.int64()) for n in names], names)

    ship(df.sparkSession)
    return cut(df.repartition(1).mapInArrow(run, schema))


def _cells_by_arrays(net: Network, target: int) -> DataFrame:
    """(loc_id, cell); locations without an edge are rows of their own."""
    rows = net.edges.select("edge_id", "p", "q", "w").unionByName(net.locations.select(F.lit(-1).cast("long").alias("edge_id"), F.col("loc_id").alias("p"), F.col("loc_id").alias("q"), F.lit(0).cast("long").alias("w")))

    def deal(rows: list[np.ndarray]) -> Iterator[dict]:
        edge = rows[3] > 0
        g = Graph.build([c[edge] for c in rows], [np.zeros(0, np.int64)] * 3, rows[1][~edge])
        yield {"loc_id": g.loc_ids, "cell": grow_arrays(g, target)}

    return _in_one_task(rows, deal, "loc_id long, cell long")


def _members_by_arrays(net: Network, starts: DataFrame, bound: int) -> DataFrame:
    """(cell, edge_id): the edges with an end within the bound of a cell's starts (cell, loc_id)."""
    none = F.lit(-1).cast("long")
    rows = net.edges.select("edge_id", "p", "q", "w").unionByName(starts.select(none.alias("edge_id"), F.col("loc_id").alias("p"), F.col("cell").alias("q"), none.alias("w")))

    def spread(rows: list[np.ndarray]) -> Iterator[dict]:
        edge = rows[3] >= 0
        loc, cell = rows[1][~edge], rows[2][~edge]
        g = Graph.build([c[edge] for c in rows], [np.zeros(0, np.int64)] * 3, loc)
        rows.clear()
        loc = np.searchsorted(g.loc_ids, loc)
        order = np.argsort(cell, kind="stable")
        loc, (cells, begin) = loc[order], np.unique(cell[order], return_index=True)
        for c, a, b in zip(cells.tolist(), begin.tolist(), np.append(begin[1:], len(loc)).tolist(), strict=True):
            locs = g.search_from(loc[a:b], bound)
            found = g.edge_ids[np.unique(g.adj_edge[concat_ranges(g.adj_start[locs], g.adj_start[locs + 1] - g.adj_start[locs])])]
            yield {"cell": np.full(len(found), c), "edge_id": found}

    return _in_one_task(rows, spread, "cell long, edge_id long")


def cell_of(net: Network, n_cells: int, coarse: int = MAX_EDGES) -> DataFrame:
    """Locations dealt to about ``n_cells`` connected parts of the network, whatever their ids: (loc_id, cell).

    Up to :data:`MAX_DEALT` edges one task deals them out. A larger network is coarsened until its links fit on the driver, the rest is
    dealt there, and clusters take their parts down again."""
    known = getattr(net, "_cells", {})
    if (n_cells, coarse) in known:
        return known[n_cells, coarse]
    n = net.locations.count()
    target = max(1, -(-n // max(1, n_cells)))
    if net.edges.count() <= MAX_DEALT:
        object.__setattr__(net, "_cells", known | {(n_cells, coarse): _cells_by_arrays(net, target)})
        return net._cells[n_cells, coarse]
    links, sizes, went = coarsen(net, max(1, target // 4), coarse)
    if links.count() > 4 * coarse or sizes.count() > 4 * coarse:
        raise TooFar("the network falls into too many clusters; ask for fewer cells")
    a, b = columns(links, "a", "b")
    cells, size = columns(sizes, "cell", "size")
    order = np.argsort(cells)
    part = grow(a, b, cells[order], size[order], target)
    out = net.edges.sparkSession.createDataFrame(pd.DataFrame({"loc_id": cells[order], "cell": part}), "loc_id long, cell long")
    for into in reversed(went):
        out = into.join(out.select(F.col("loc_id").alias("_t"), F.col("cell").alias("_part")), F.col("into") == F.col("_t")).select(F.col("cell").alias("loc_id"), F.col("_part").alias("cell"))
    return cut(out)


def parts_of(net: Network, starts: Callable[[DataFrame], DataFrame], bound: int, n_cells: int | None = None, cells: DataFrame | None = None, positions: DataFrame | None = None, most: bool = False) -> tuple[DataFrame, DataFrame]:
    """cells(loc_id, cell) and members (cell, edge_id): the edges within ``bound`` of a cell's ``starts(cells)`` -> (cell, loc_id).

    ``most``: the starts are those of all edges. The numbers of edges, and those of the positions, are measured; cells are made smaller, up to three times, where one has more than a
    task may hold."""
    n_cells = n_cells or max(2, net.edges.count() // CELL_EDGES)
    inc = net.incidence().select(F.col("loc_id").alias("_l"), "edge_id")
    arrays = net.edges.count() <= MAX_DEALT
    for _ in range(4):
        dealt = cells if cells is not None else cell_of(net, n_cells)
        if arrays and most:  # as good for other positions on the network
            key = bound, id(dealt)
            if key not in (known := getattr(net, "_members", {})):
                object.__setattr__(net, "_members", known | {key: (dealt, _members_by_arrays(net, starts(dealt), bound))})
            members = net._members[key][1]
        elif arrays:
            members = _members_by_arrays(net, starts(dealt), bound)
        else:
            near = _relax(net, starts(dealt).select(F.col("cell").alias("src"), "loc_id", F.lit(0).cast("long").alias("d")), bound)
            members = cut(near.join(inc, F.col("loc_id") == F.col("_l")).select(F.col("src").alias("cell"), "edge_id").distinct())
        counts = members.withColumn("_n", F.lit(0).cast("long")) if positions is None else members.join(positions.groupBy(F.col("edge_id").alias("_e")).agg(F.count(F.lit(1)).alias("_n")), F.col("edge_id") == F.col("_e"), "left")
        edges, places = counts.groupBy("cell").agg(F.count(F.lit(1)).alias("e"), F.coalesce(F.sum("_n"), F.lit(0)).alias("p")).agg(F.max("e"), F.max("p")).first()
        if (edges or 0) <= MAX_EDGES and (places or 0) <= MAX_POSITIONS:
            return dealt, members
        if cells is not None:
            break
        n_cells *= 2
    raise TooFar(f"a part of the network within {bound} has {edges} edges and {places} positions; ask for a smaller radius")


def by_cells(net: Network, positions: DataFrame, wanted: DataFrame, kernel: Rows, schema: str, names: list[str], bound: int, n_cells: int | None = None, cells: DataFrame | None = None) -> DataFrame:
    """Each cell gets the edges within ``bound`` of those that it is asked, with their positions. An edge belongs to the cell it starts in."""
    wanted = once(wanted)
    most = 2 * wanted.count() >= net.edges.count()  # then the parts have room for all edges
    asked = net.edges if most else net.edges.join(wanted.select(F.col("edge_id").alias("_a")), F.col("edge_id") == F.col("_a"), "left_semi")

    def starts(dealt: DataFrame) -> DataFrame:
        own = dealt.select(F.col("loc_id").alias("_l"), "cell")
        return asked.join(own, F.col("p") == F.col("_l")).select("cell", F.explode(F.array("p", "q")).alias("loc_id"))

    cells, members = parts_of(net, starts, bound, n_cells, cells, positions, most)
    own = cells.select(F.col("loc_id").alias("_l"), F.col("cell").alias("_own"))
    ends = net.edges.join(own, F.col("p") == F.col("_l")).select(F.col("edge_id").alias("_e"), "p", "q", "w", "_own")
    e = members.join(ends, F.col("edge_id") == F.col("_e")).join(wanted.select(F.col("edge_id").alias("_a")), F.col("edge_id") == F.col("_a"), "left")
    e = e.select("cell", "edge_id", "p", "q", F.col("w").alias("w"), ((F.col("cell") == F.col("_own")) & F.col("_a").isNotNull()).cast("long").alias("mine"))
    x = positions.select(F.col("edge_id").alias("_e"), "offset", "mult")
    x = members.join(x, F.col("edge_id") == F.col("_e")).select("cell", "edge_id", F.col("offset").alias("p"), F.col("mult").alias("q"), F.lit(-1).cast("long").alias("w"), F.lit(0).cast("long").alias("mine"))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        pdf = pd.concat(frames)
        edge, pos = pdf[pdf.w >= 0], pdf[pdf.w < 0]
        mine = np.sort(edge.edge_id[edge.mine == 1].to_numpy())
        if not len(mine):
            return
        g = Graph.build((edge.edge_id, edge.p, edge.q, edge.w), (pos.edge_id, pos.p, pos.q))
        g.total_len, g.total_n = None, None
        for at in range(0, len(mine), 256):
            for out in parts_made(kernel(g, np.searchsorted(g.edge_ids, mine[at : at + 256]))):
                yield pd.DataFrame(out)[names]

    # few cells to a task, as one takes long
    n = max(int(net.edges.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(2_000, 4 * net.edges.count() // CELL_EDGES))
    return e.unionByName(x).repartition(n, "cell").groupBy("cell").applyInPandas(run, schema)


# ---- distances -------------------------------------------------------------------------------------------------------


def _relax(net: Network, start: DataFrame, bound: int, max_rounds: int = MAX_ROUNDS, buckets: int = 8) -> DataFrame:
    """start(src, loc_id, d) -> all (src, loc_id, d) within the bound, settled in buckets of distance.

    A settled bucket is written once and not touched again; only what it reaches is shuffled. New rows can collide with buckets
    no further back than the longest edge, so they are checked against these alone. A bucket no wider than the shortest edge
    is settled in one step, a wider one once nothing in it improves."""
    inc = net.incidence().select(F.col("loc_id").alias("_from"), "other", "w")
    least, most = (int(x or 1) for x in net.edges.agg(F.min("w"), F.max("w")).first())
    width = max(least, -(-bound // buckets))
    key = ["src", "loc_id"]
    lowest = lambda df: df.groupBy(*key).agg(F.min("d").alias("d"))
    union = lambda frames: reduce(DataFrame.unionByName, frames)
    done: list[tuple[int, DataFrame]] = []
    pool, rounds = cut(lowest(start)), 0
    while (low := pool.agg(F.min("d")).first()[0]) is not None:
        high = low + width
        recent = [df for top, df in done if top > low - most]
        fresh = lowest(pool.filter(F.col("d") < high))
        fresh = cut(fresh.join(union(recent).select(*key), key, "left_anti") if recent else fresh)
        here, beyond = fresh, [pool.filter(F.col("d") >= high)]
        while True:
            if (rounds := rounds + 1) > max_rounds:
                raise TooFar(f"distances up to {bound} take more than {max_rounds} rounds; lengths from {least} to {most}")
            tried = fresh.join(inc, F.col("loc_id") == F.col("_from")).select("src", F.col("other").alias("loc_id"), (F.col("d") + F.col("w")).alias("d")).filter(F.col("d") <= bound)
            tried = cut(lowest(tried))
            beyond.append(tried.filter(F.col("d") >= high))
            if width <= least:
                break
            better = tried.filter(F.col("d") < high)
            better = better.join(union(recent).select(*key), key, "left_anti") if recent else better
            better = better.join(here.select(*key, F.col("d").alias("_old")), key, "left").filter(F.col("_old").isNull() | (F.col("d") < F.col("_old"))).drop("_old")
            fresh = cut(better)
            if fresh.isEmpty():
                break
            here = cut(lowest(here.unionByName(fresh)))
        done.append((high, here))
        settled = union([here, *recent]).select(*key)
        pool = cut(lowest(union(beyond)).join(settled, key, "left_anti"))
    return union([df for _, df in done]) if done else pool


def bounded(net: Network, t: int, sources: DataFrame | None = None, strategy: str = "auto") -> DataFrame:
    """(src, loc, d) for all locations within t of each source (all locations, or those of ``sources(loc_id)``)."""
    wanted = (sources or net.locations).select("loc_id").distinct()
    if strategy == "auto":
        strategy = "broadcast" if fits(net) else "cells"
    if strategy == "cells":
        return _bounded_by_cells(net, t, wanted)
    if strategy == "relax":
        return _relax(net, wanted.select(F.col("loc_id").alias("src"), "loc_id", F.lit(0).cast("long").alias("d")), t).withColumnRenamed("loc_id", "loc")
    shared = ship(net.edges.sparkSession).sparkContext.broadcast(graph_of(net))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            g = shared.value
            for src in b.column("loc_id").to_numpy(zero_copy_only=False):
                locs, d = g.search(int(np.searchsorted(g.loc_ids, src)), t)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(locs), src)), pa.array(g.loc_ids[locs]), pa.array(d)], ["src", "loc", "d"])

    return wanted.repartition(net.edges.sparkSession.sparkContext.defaultParallelism, "loc_id").mapInArrow(run, "src long, loc long, d long")


def _bounded_by_cells(net: Network, t: int, wanted: DataFrame, n_cells: int | None = None) -> DataFrame:
    """Each cell searches from its own sources in its part of the network, whose margin is as wide as the bound."""
    ship(net.edges.sparkSession)
    sources = wanted.select(F.col("loc_id").alias("_w"))
    cells, members = parts_of(check_network(net), lambda dealt: dealt.join(sources, F.col("loc_id") == F.col("_w"), "left_semi"), t, n_cells)
    e = members.select("cell", F.col("edge_id").alias("_m")).join(net.edges, F.col("_m") == F.col("edge_id")).select("cell", "edge_id", "p", "q", "w")
    s = cells.join(sources, F.col("loc_id") == F.col("_w"), "left_semi").select("cell", F.lit(-1).cast("long").alias("edge_id"), F.col("loc_id").alias("p"), F.col("loc_id").alias("q"), F.lit(0).cast("long").alias("w"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        edge, src = pdf[pdf.edge_id >= 0], np.sort(pdf.p[pdf.edge_id < 0].to_numpy())
        g = Graph.build((edge.edge_id, edge.p, edge.q, edge.w), [np.zeros(0, np.int64)] * 3, src)
        found = [(v, *g.search(int(np.searchsorted(g.loc_ids, v)), t)) for v in src]
        none = np.zeros(0, np.int64)
        return pd.DataFrame({"src": np.repeat(src, [len(x[1]) for x in found]), "loc": g.loc_ids[np.concatenate([none, *(x[1] for x in found)])], "d": np.concatenate([none, *(x[2] for x in found)])})

    return e.unionByName(s).groupBy("cell").applyInPandas(run, "src long, loc long, d long")


def event_to_location(pos: DataFrame, net: Network, reach: DataFrame, t: int) -> DataFrame:
    """(edge_id, offset, loc, d): the smaller way over either end of the event's edge."""
    on = pos.join(net.edges.select(F.col("edge_id").alias("_e"), "p", "q", "w"), F.col("edge_id") == F.col("_e"))
    ends = on.select("edge_id", "offset", F.explode(F.array(F.struct(F.col("p").alias("end"), F.col("offset").alias("go")), F.struct(F.col("q").alias("end"), (F.col("w") - F.col("offset")).alias("go")))).alias("x"))
    far = ends.join(reach, F.col("x.end") == F.col("src")).withColumn("d", F.col("x.go") + F.col("d")).filter(F.col("d") <= t)
    return far.groupBy("edge_id", "offset", "loc").agg(F.min("d").alias("d"))


def event_to_event(pos: DataFrame, net: Network, to_location: DataFrame, t: int) -> DataFrame:
    """(edge_id, offset, edge_id2, offset2, mult2, d) within t: over the ends of the other edge, or straight along the own edge."""
    e = net.edges.select(F.col("edge_id").alias("edge_id2"), F.explode(F.array(F.struct(F.col("p").alias("end"), F.lit(True).alias("low")), F.struct(F.col("q").alias("end"), F.lit(False).alias("low")))).alias("x"), "w")
    other = pos.select(F.col("edge_id").alias("_f"), F.col("offset").alias("offset2"), F.col("mult").alias("mult2"))
    over = to_location.join(e, F.col("loc") == F.col("x.end")).join(other, F.col("edge_id2") == F.col("_f"))
    over = over.withColumn("d", F.col("d") + F.when(F.col("x.low"), F.col("offset2")).otherwise(F.col("w") - F.col("offset2")))
    straight = pos.select("edge_id", "offset").join(other, F.col("edge_id") == F.col("_f")).select("edge_id", "offset", F.col("edge_id").alias("edge_id2"), "offset2", "mult2", F.abs(F.col("offset") - F.col("offset2")).alias("d"))
    both = over.select("edge_id", "offset", "edge_id2", "offset2", "mult2", "d").unionByName(straight).filter(F.col("d") <= t)
    return both.groupBy("edge_id", "offset", "edge_id2", "offset2", "mult2").agg(F.min("d").alias("d"))


def event_pairs(net: Network, pos: DataFrame, t: int, plan: str = "auto", n_cells: int | None = None) -> DataFrame:
    """The rows of :func:`event_to_event`, straight from what lies around each edge: nothing but positions is shuffled, and rows leave a
    worker part by part."""
    schema = "edge_id long, offset long, edge_id2 long, offset2 long, mult2 long, d long"
    return over_edges(net, pos, lambda g, edges: _pairs_of(g, edges, t), schema, t, plan, n_cells=n_cells)


def _pairs_of(g: Graph, edges: np.ndarray, t: int) -> Iterator[dict]:
    step = max(1, g.at_once() // 4)
    for at in range(0, len(edges), step):
        some = edges[at : at + step]
        g.remember(np.concatenate([g.p[some], g.q[some]]), t)
        for e in some:
            near, w, (xs, _) = g.near_edges(e, t), int(g.w[e]), g.positions_of(e)
            near = near.take(near.d_min <= t)
            counts = g.pos_start[near.f + 1] - g.pos_start[near.f]
            y, row = concat_ranges(g.pos_start[near.f], counts), np.repeat(np.arange(len(near.f)), counts)
            own = np.arange(g.pos_start[e], g.pos_start[e + 1])
            for a in range(0, len(xs), max(1, PAIRS // max(1, len(y) + len(own)))):
                x = xs[a : a + max(1, PAIRS // max(1, len(y) + len(own)))]
                at_p, at_q = near.end_distances(x, w)
                over = np.minimum(at_p[row] + g.pos_off[y][:, None], at_q[row] + (near.w[row] - g.pos_off[y])[:, None])
                round_ = np.minimum(x + w - xs[:, None] + near.across, xs[:, None] + w - x + near.across)
                d = np.concatenate([over, np.minimum(np.abs(xs[:, None] - x), round_)])
                j, i = (d <= t).nonzero()
                k = np.concatenate([y, own])[j]
                yield {"edge_id": np.full(len(i), g.edge_ids[e]), "offset": x[i], "edge_id2": g.edge_ids[g.pos_edge[k]], "offset2": g.pos_off[k], "mult2": g.pos_mult[k], "d": d[j, i]}
