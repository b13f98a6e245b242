"""Hotspots of a given radius: events and length within travel distance t of every position, by five methods."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netspot.common import once
from netspot.functions import kernels, stat
from netspot.model import LOCAL, Network, check_events, check_network
from netspot.operators import pairs, reach

METHODS = ("event_traversal", "edge_batch", "edge_sweep", "relational", "neighbour_share", "neighbour_share_near")
ROWS = 100_000  # that a worker holds before it hands them on


def _kernel(method: str, t: int, categories: bool):
    def run(g: kernels.Graph, edges: np.ndarray) -> dict:
        places = g.pos_start[edges + 1] - g.pos_start[edges]
        at = kernels.concat_ranges(g.pos_start[edges], places)
        if method == "event_traversal":
            n, length = kernels.traverse_many(g, edges, t)
        else:
            n, length = kernels.local_many(g, edges, t, method, categories)
        return {"edge_id": np.repeat(g.edge_ids[edges], places), "offset": g.pos_off[at], "mult": g.pos_mult[at], "n": n, "len": length}

    return run


def local_stat(net: Network, pos: DataFrame, t: int, method: str = "edge_sweep", centre: str = "include", plan: str = "auto", categories: bool = True, targets: DataFrame | None = None, n_cells: int | None = None) -> DataFrame:
    """(edge_id, offset, mult, n, len) for every position. All methods give the same numbers.

    ``centre='exclude'`` leaves the event itself out. ``categories=False`` turns the whole-edge rule off.
    ``plan``: see :func:`reach.over_edges`; ``relational`` needs none. ``targets(edge_id)`` limits the edges asked."""
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    if method == "relational":
        # many joins read them: written once, they are no part of the plan, which the driver would hold many times over
        net, pos = Network(once(net.locations), once(net.edges)), once(pos)
        check_events(check_network(net), pos)
        out = relational(net, pos, t, targets)
    else:
        out = reach.over_edges(net, pos, _kernel(method, t, categories), LOCAL, t, plan, targets, n_cells)
    return out if centre == "include" else out.withColumn("n", F.col("n") - 1)


def local_stats(net: Network, pos: DataFrame, asked: list[tuple[int, str]], plan: str = "auto", n_cells: int | None = None, least: float | None = None) -> DataFrame:
    """(t, method, ...) with the columns of :func:`local_stat` for every radius and method of ``asked``, in one pass over the edges: each
    method does all of its counting, but what lies around an edge is searched once, at the largest radius.

    ``least``: positions whose z is surely lower do not leave the workers."""
    methods = sorted({m for _, m in asked})
    if not set(methods) <= {"edge_batch", "edge_sweep", *kernels.SHARED}:
        raise ValueError(f"not a method that takes many edges: {methods}")
    if least is not None:
        row = stat.network_totals(net, pos).first()
        totals = int(row["total_len"]), int(row["n_events"])

    def rows(g: kernels.Graph, edges: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        for t, method, some, n, length in kernels.local_each(g, edges, asked):
            places = g.pos_start[some + 1] - g.pos_start[some]
            at = kernels.concat_ranges(g.pos_start[some], places)
            columns = np.repeat(g.edge_ids[some], places), g.pos_off[at], g.pos_mult[at], n, length
            if least is not None:  # far more than a double can be wrong by
                maybe = np.flatnonzero(~(kernels.z_values(n, length, *totals) < least - 1e-6))
                columns = tuple(c[maybe] for c in columns)
            same = lambda v, k=len(columns[0]): np.full(k, v, np.int64)
            yield same(t), same(methods.index(method)), *columns

    def run(g: kernels.Graph, edges: np.ndarray) -> Iterator[dict]:
        names, held = ("t", "_m", "edge_id", "offset", "mult", "n", "len"), []
        joined = lambda: {c: np.concatenate(v) for c, v in zip(names, zip(*held, strict=True), strict=True)}
        for part in rows(g, edges):
            held.append(part)
            if sum(len(p[0]) for p in held) >= ROWS:
                yield joined()
                held = []
        if held:
            yield joined()

    out = reach.over_edges(net, pos, run, "t long, _m long, " + LOCAL, max(t for t, _ in asked), plan, n_cells=n_cells)
    return out.withColumn("method", F.element_at(F.array(*map(F.lit, methods)), (F.col("_m") + 1).cast("int"))).drop("_m")


def counted(net: Network, pos: DataFrame, asked: list[tuple[int, str]], alpha: float, **options) -> DataFrame:
    """(t, method, positions, hotspots, n_sum, len_sum): what is above the level, a row for each radius and method."""
    pos = once(pos)
    found = stat.finalise(local_stats(net, pos, asked, least=stat.z_of(alpha), **options), stat.network_totals(net, pos))
    hot = stat.is_hotspot(F.col("z"), alpha)
    sums = [F.sum(F.when(hot, F.col(c))).alias(name) for c, name in (("mult", "hotspots"), ("n", "n_sum"), ("len", "len_sum"))]
    found = found.groupBy(F.col("t").alias("_t"), F.col("method").alias("_m")).agg(F.count(F.when(hot, 1)).alias("positions"), *sums)
    rows = net.edges.sparkSession.createDataFrame(asked, "t long, method string")
    return rows.join(found, (F.col("t") == F.col("_t")) & (F.col("method") == F.col("_m")), "left").drop("_t", "_m").withColumn("positions", F.coalesce("positions", F.lit(0)))


def hotspots(net: Network, pos: DataFrame, t: int, alpha: float, **options) -> DataFrame:
    """Positions whose statistic exceeds the alpha quantile, with k, var, z and sig. The raw events are folded into positions once."""
    pos = once(pos)
    return stat.hotspots(stat.finalise(local_stat(net, pos, t, **options), stat.network_totals(net, pos)), alpha)


def own_edge(net: Network, pos: DataFrame, t: int, across: DataFrame | None = None) -> DataFrame:
    """(edge_id, offset, mult, w, n, len) on the own edge: a sliding window, and for edges longer than the way round, that way.

    ``across(edge_id, d)``: distance between an edge's ends, where it is within t."""
    near = W.partitionBy("edge_id").orderBy("offset").rangeBetween(-t, t)
    on = pos.join(net.edges.select(F.col("edge_id").alias("_e"), "w"), F.col("edge_id") == F.col("_e")).drop("_e")
    out = on.withColumn("n", F.sum("mult").over(near)).withColumn("len", F.least(F.col("offset") + t, F.col("w")) - F.greatest(F.col("offset") - t, F.lit(0)))
    if across is None:
        return out
    short = across.join(net.edges.select(F.col("edge_id").alias("_e"), F.col("w").alias("_w")), (F.col("edge_id") == F.col("_e")) & (F.col("d") < F.col("_w"))).select("_e", "d")
    x, w = F.col("offset"), F.col("w")
    round_ = on.join(short, F.col("edge_id") == F.col("_e"))
    round_ = round_.withColumn("rp", t - F.least(x, w - x + F.col("d"))).withColumn("rq", t - F.least(w - x, x + F.col("d")))
    # beyond the straight window: from p up to rp, from q down to w - rq
    round_ = round_.withColumn("hi", F.least("rp", x - t - 1)).withColumn("lo", F.greatest(w - F.col("rq"), x + t + 1))
    other = pos.select(F.col("edge_id").alias("_f"), F.col("offset").alias("y"), F.col("mult").alias("m"))
    extra = round_.join(other, F.col("edge_id") == F.col("_f")).filter((F.col("y") <= F.col("hi")) | (F.col("y") >= F.col("lo"))).groupBy(F.col("edge_id").alias("_xe"), F.col("offset").alias("_xo")).agg(F.sum("m").alias("_n"))
    longer = round_.select(F.col("edge_id").alias("_le"), F.col("offset").alias("_lo"), (F.least(x, t + F.greatest("rp", F.lit(0))) + F.least(w - x, t + F.greatest("rq", F.lit(0)))).alias("_len"))
    out = out.join(extra, (F.col("edge_id") == F.col("_xe")) & (F.col("offset") == F.col("_xo")), "left").join(longer, (F.col("edge_id") == F.col("_le")) & (F.col("offset") == F.col("_lo")), "left")
    return out.select("edge_id", "offset", "mult", "w", (F.col("n") + F.coalesce("_n", F.lit(0))).alias("n"), F.coalesce("_len", "len").alias("len"))


def fold_full(categorised: DataFrame) -> DataFrame:
    """(e, n, len) of the edges wholly within reach of e: no position is touched."""
    return categorised.filter("cat = 1").groupBy("e").agg(F.sum("n_f").alias("n"), F.sum("w_f").alias("len"))


def partial_asof(categorised: DataFrame, pos: DataFrame, t: int) -> DataFrame:
    """(e, offset, n, len) from partly covered edges: keys and profiles in one order, the last count before each key wins."""
    x = pos.select(F.col("edge_id").alias("_e"), F.col("offset").alias("x"))
    at = categorised.filter("cat = 3").join(x, F.col("e") == F.col("_e"))
    back = F.col("w_e") - F.col("x")
    at = at.withColumn("rp", pairs.remaining_reach(F.col("x"), back, F.col("dpp"), F.col("dqp"), t)).withColumn("rq", pairs.remaining_reach(F.col("x"), back, F.col("dpq"), F.col("dqq"), t))
    reached = F.greatest("rp", F.lit(0)) + F.greatest("rq", F.lit(0))
    at = at.withColumn("whole", reached >= F.col("w_f"))
    lengths = at.select("e", "x", F.when(F.col("whole"), F.col("n_f")).otherwise(0).alias("n"), F.least(reached, F.col("w_f")).alias("len"))
    # two keys for each: up to rp counts, up to w - rq - 1 is taken from all
    probe = F.array(F.struct(F.col("rp").alias("key"), F.lit(1).alias("sign"), F.lit(0).cast("long").alias("all")), F.struct((F.col("w_f") - F.col("rq") - 1).alias("key"), F.lit(-1).alias("sign"), F.col("n_f").alias("all")))
    keys = at.filter("not whole and n_f > 0").select("e", "x", "f", F.explode(probe).alias("k"), "rp", "rq").filter("(k.sign = 1 and rp >= 0) or (k.sign = -1 and rq >= 0)")
    keys = keys.select("f", F.col("k.key").alias("key"), F.lit(1).alias("kind"), "e", "x", F.col("k.sign").alias("sign"), F.col("k.all").alias("all"), F.lit(None).cast("long").alias("cum"))
    none = lambda kind: F.lit(None).cast(kind)
    profile = pos.withColumn("cum", F.sum("mult").over(W.partitionBy("edge_id").orderBy("offset").rowsBetween(W.unboundedPreceding, 0)))
    profile = profile.select(F.col("edge_id").alias("f"), F.col("offset").alias("key"), F.lit(0).alias("kind"), none("long").alias("e"), none("long").alias("x"), none("int").alias("sign"), none("long").alias("all"), "cum")
    last = F.last("cum", ignorenulls=True).over(W.partitionBy("f").orderBy("key", "kind").rowsBetween(W.unboundedPreceding, 0))
    counted = keys.unionByName(profile).withColumn("upto", F.coalesce(last, F.lit(0))).filter("kind = 1")
    counted = counted.select("e", "x", (F.col("all") + F.col("sign") * F.col("upto")).alias("n"), F.lit(0).cast("long").alias("len"))
    return lengths.unionByName(counted).groupBy("e", F.col("x").alias("offset")).agg(F.sum("n").alias("n"), F.sum("len").alias("len"))


def categorised_pairs(net: Network, pos: DataFrame, t: int, targets: DataFrame | None = None, strategy: str = "auto") -> tuple[DataFrame, DataFrame]:
    """The pairs of edges with events and their categories, and the distances used."""
    asked = (targets or pos).select("edge_id").distinct()
    ends = net.edges.join(asked.withColumnRenamed("edge_id", "_a"), F.col("edge_id") == F.col("_a"), "left_semi").select(F.explode(F.array("p", "q")).alias("loc_id"))
    far = reach.bounded(net, t, ends, strategy)
    return pairs.categorise(pairs.with_bounds(pairs.candidates(net, far, asked), net, stat.edge_counts(net, pos)), t), far


def relational(net: Network, pos: DataFrame, t: int, targets: DataFrame | None = None, strategy: str = "auto") -> DataFrame:
    """The whole computation as joins, windows and sums."""
    cats, far = categorised_pairs(net, pos, t, targets, strategy)
    across = net.edges.join(far, (F.col("p") == F.col("src")) & (F.col("q") == F.col("loc"))).select("edge_id", "d")
    asked = pos if targets is None else pos.join(targets.select(F.col("edge_id").alias("_t")).distinct(), F.col("edge_id") == F.col("_t"), "left_semi")
    own = own_edge(net, pos, t, across)
    if targets is not None:
        own = own.join(targets.select(F.col("edge_id").alias("_t")).distinct(), F.col("edge_id") == F.col("_t"), "left_semi")
    full = fold_full(cats).select(F.col("e").alias("_fe"), F.col("n").alias("_fn"), F.col("len").alias("_fl"))
    part = partial_asof(cats, asked, t) if targets is None else partial_asof(cats, pos, t)
    part = part.select(F.col("e").alias("_pe"), F.col("offset").alias("_po"), F.col("n").alias("_pn"), F.col("len").alias("_pl"))
    out = own.join(full, F.col("edge_id") == F.col("_fe"), "left").join(part, (F.col("edge_id") == F.col("_pe")) & (F.col("offset") == F.col("_po")), "left")
    add = lambda *c: sum((F.coalesce(x, F.lit(0)) for x in c[1:]), F.col(c[0]))
    return out.select("edge_id", "offset", "mult", add("n", "_fn", "_pn").alias("n"), add("len", "_fl", "_pl").alias("len"))


def isodistance(net: Network, pos: DataFrame, edge_id: int, offset: int, t: int) -> DataFrame:
    """(edge_id, lo, hi, whole): the parts of the network within t of one place, as disjoint stretches."""
    one = net.edges.filter(F.col("edge_id") == edge_id)
    far = reach.bounded(net, t, one.select(F.explode(F.array("p", "q")).alias("loc_id")), "relax")
    here = one.select(F.lit(offset).cast("long").alias("x"), "p", "q", "w")
    go = here.select(F.explode(F.array(F.struct(F.col("p").alias("end"), F.col("x").alias("go")), F.struct(F.col("q").alias("end"), (F.col("w") - F.col("x")).alias("go")))).alias("s"))
    at = go.join(far, F.col("s.end") == F.col("src")).groupBy("loc").agg(F.min(F.col("s.go") + F.col("d")).alias("d")).filter(F.col("d") <= t)
    inc = net.incidence()
    stretch = at.join(inc, F.col("loc") == F.col("loc_id")).withColumn("r", F.least(t - F.col("d"), F.col("w")))
    stretch = stretch.select("edge_id", "w", F.when(F.col("side") == "p", F.lit(0).cast("long")).otherwise(F.col("w") - F.col("r")).alias("lo"), F.when(F.col("side") == "p", F.col("r")).otherwise(F.col("w")).alias("hi"))
    straight = one.select("edge_id", "w", F.greatest(F.lit(offset - t), F.lit(0)).cast("long").alias("lo"), F.least(F.lit(offset + t).cast("long"), F.col("w")).alias("hi"))
    parts = stretch.unionByName(straight).filter("hi > lo")
    by = W.partitionBy("edge_id").orderBy("lo", "hi")
    parts = parts.withColumn("_new", (F.coalesce(F.max("hi").over(by.rowsBetween(W.unboundedPreceding, -1)), F.lit(-1)) < F.col("lo")).cast("int"))
    parts = parts.withColumn("_run", F.sum("_new").over(by.rowsBetween(W.unboundedPreceding, 0)))
    merged = parts.groupBy("edge_id", "w", "_run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    return merged.select("edge_id", "lo", "hi", ((F.col("lo") == 0) & (F.col("hi") == F.col("w"))).alias("whole"))
