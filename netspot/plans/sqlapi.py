"""The methods from SQL: views, functions, table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from netspot.functions import kernels, stat
from netspot.model import Network
from netspot.operators import fixed, reach
from netspot.shipping import ship

MAX_EDGES = 4_000_000  # of a network that isodistance gets, as arrays: about 150 bytes an edge in a worker


def register(spark: SparkSession, net: Network, pos: DataFrame, t: int, method: str = "edge_sweep") -> None:
    """Views net_edges, net_positions, net_reach, net_pairs, net_local_stat and the functions normal_cdf, normal_quantile,
    isodistance(edge_id, offset, t) and radius_profile(edge_id, offset). The table functions need a network that can be broadcast."""
    net.edges.createOrReplaceTempView("net_edges")
    pos.createOrReplaceTempView("net_positions")
    pairs, far = fixed.categorised_pairs(net, pos, t)
    far.createOrReplaceTempView("net_reach")
    pairs.createOrReplaceTempView("net_pairs")
    stat.finalise(fixed.local_stat(net, pos, t, method=method), stat.network_totals(net, pos)).createOrReplaceTempView("net_local_stat")
    register_functions(spark)
    register_tables(spark, net, pos)


def register_functions(spark: SparkSession) -> None:
    """normal_cdf and normal_quantile as functions of SQL text, which become plain expressions of the query that uses them."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION normal_cdf(z DOUBLE) RETURNS DOUBLE RETURN {stat.normal_cdf_sql('z')}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION normal_quantile(p DOUBLE) RETURNS DOUBLE RETURN {stat.normal_quantile_sql('p')}")


def register_tables(spark: SparkSession, net: Network, pos: DataFrame) -> None:
    """A stretch needs no events, so a network of up to :data:`MAX_EDGES` edges does for isodistance, with any number of them;
    radius_profile reads all events in a task, and says so where they do not fit there."""
    whole = reach.fits(net, pos)
    if not whole and not reach.fits(net, max_edges=MAX_EDGES):
        raise ValueError("the network is too large for table functions; use the DataFrame methods")
    shared = ship(spark).sparkContext.broadcast(reach.graph_of(net, pos if whole else None))

    class Isodistance:
        """Rows (on_edge, lo, hi): the stretches within t of a place, entered from each end; merge them where both meet."""

        def eval(self, edge_id: int, offset: int, t: int):
            g = shared.value
            e = int(kernels.np.searchsorted(g.edge_ids, edge_id))
            w = int(g.w[e])
            best: dict[int, int] = {}
            for end, go in ((int(g.p[e]), offset), (int(g.q[e]), w - offset)):
                if go <= t:
                    for v, d in zip(*(x.tolist() for x in g.search(end, t - go)), strict=True):
                        best[v] = min(go + d, best.get(v, t))
            parts: dict[int, list[tuple[int, int]]] = {e: [(max(offset - t, 0), min(offset + t, w))]}
            for v, d in best.items():
                for f in g.adj_edge[g.adj_start[v] : g.adj_start[v + 1]].tolist():
                    r = min(t - d, int(g.w[f]))
                    parts.setdefault(f, []).append((0, r) if g.p[f] == v else (int(g.w[f]) - r, int(g.w[f])))
            for f, spans in sorted(parts.items()):
                merged: list[list[int]] = []
                for lo, hi in sorted(spans):
                    if merged and lo <= merged[-1][1]:
                        merged[-1][1] = max(merged[-1][1], hi)
                    elif hi > lo:
                        merged.append([lo, hi])
                for lo, hi in merged:
                    yield Row(on_edge=int(g.edge_ids[f]), lo=lo, hi=hi)

    class RadiusProfile:
        """Rows (radius, n, len, z) for every candidate radius of a place."""

        def eval(self, edge_id: int, offset: int):
            if not whole:
                raise ValueError("network or events are too many for radius_profile in SQL; use free.radius_profile")
            g = shared.value
            e = int(kernels.np.searchsorted(g.edge_ids, edge_id))
            bound = int(g.w.sum())
            lad = kernels.Ladder(g, e, offset, g.near_edges(e, bound), bound)
            radii = kernels.np.unique(lad.dist[lad.dist > 0])
            n, length = lad.count(radii), lad.length(radii)
            for row in zip(radii.tolist(), n.tolist(), length.tolist(), kernels.z_values(n, length, g.total_len, g.total_n).tolist(), strict=True):
                yield row

    spark.udtf.register("isodistance", F.udtf(Isodistance, returnType="on_edge long, lo long, hi long"))
    spark.udtf.register("radius_profile", F.udtf(RadiusProfile, returnType="radius long, n long, len long, z double"))
