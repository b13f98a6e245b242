"""Queries on the given tables and their twins: every method, variant, baseline, measure and workload."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netspot import oracles as O
from netspot.common import cut, once, ready_checkpoints
from netspot.functions import stat
from netspot.model import Network
from netspot.operators import fixed, free, overlay, reach
from netspot.plans import measure, report, sqlapi
from netspot.sources import layouts
from netspot.sources.tables import load
from netspot.streaming import windows

T, T_WIDE, ALPHA = 200, 600, 0.94
ALPHAS = (0.90, 0.92, 0.94, 0.96, 0.98)
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return add


def planted(spark: SparkSession, sf_dir: str):
    net = layouts.grid(spark, sf_dir)
    return net, overlay.positions(layouts.planted_orders(spark, sf_dir, net))


def uniform(spark: SparkSession, sf_dir: str):
    net = layouts.grid(spark, sf_dir)
    return net, overlay.positions(layouts.uniform_orders(spark, sf_dir, net))


def crowded(spark: SparkSession, sf_dir: str):
    net = layouts.grid(spark, sf_dir)
    return net, overlay.positions(layouts.lines_of_orders(spark, sf_dir, net))


def small(spark: SparkSession, sf_dir: str):
    net = layouts.ring(spark, sf_dir)
    return net, overlay.positions(layouts.small_customers(spark, sf_dir, net))


def written(net: Network) -> Network:
    """For a network that many jobs read."""
    return Network(cut(net.locations), cut(net.edges))


def rounded(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in columns})


PLANTED, UNIFORM, CROWDED, SMALL = (O.grid(), O.planted_orders()), (O.grid(), O.uniform_orders()), (O.grid(), O.lines_of_orders()), (O.ring(), O.small_customers())
Z = repr(stat.z_of(ALPHA))


# ---- data model ------------------------------------------------------------------------------------------------------


@query(O.sql(O.grid(), select="SELECT edge_id::BIGINT AS edge_id, p, q, w FROM e"))
def network_edges(spark, sf_dir):
    return layouts.grid(spark, sf_dir).edges


@query(O.sql(O.ring(), select="SELECT edge_id::BIGINT AS edge_id, p, q, w FROM e"))
def network_ring(spark, sf_dir):
    return layouts.ring(spark, sf_dir).edges


@query("SELECT row_number() OVER (ORDER BY p, q) - 1 AS edge_id, p, q, w FROM (SELECT s_suppkey::BIGINT AS p, lead(s_suppkey::BIGINT) OVER k AS q, (floor(abs(s_acctbal - lead(s_acctbal) OVER k))::BIGINT % 121 + 40) AS w FROM supplier WINDOW k AS (PARTITION BY s_nationkey ORDER BY s_suppkey)) WHERE q IS NOT NULL")
def network_chains(spark, sf_dir):
    return layouts.chains(spark, sf_dir).edges


TOTALS_SQL = "SELECT (SELECT count(*) FROM loc) AS n_locations, (SELECT count(*) FROM e) AS n_edges, L AS total_len, (SELECT sum(mult)::BIGINT FROM pos) AS n_events, (SELECT count(*) FROM pos) AS n_positions, (SELECT count(DISTINCT edge_id) FROM pos) AS n_event_edges, (SELECT count(*) + count(DISTINCT edge_id) FROM pos) AS n_segments, round(((SELECT sum(mult)::BIGINT FROM pos) - 1) / L::DOUBLE, 6) AS rho FROM tot"


@query(O.sql(*PLANTED, select=TOTALS_SQL))
def network_totals(spark, sf_dir):
    return rounded(stat.network_totals(*planted(spark, sf_dir)), "rho")


@query(O.sql(*PLANTED, select="SELECT e.edge_id::BIGINT AS edge_id, coalesce(sum(mult), 0)::BIGINT AS n FROM e LEFT JOIN pos USING (edge_id) GROUP BY ALL"))
def edge_counts(spark, sf_dir):
    return stat.edge_counts(*planted(spark, sf_dir))


@query(O.sql(*CROWDED, select='SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", mult FROM pos'))
def positions(spark, sf_dir):
    return crowded(spark, sf_dir)[1]


SEGMENTS_SQL = "SELECT edge_id::BIGINT AS edge_id, lo::BIGINT AS lo, hi::BIGINT AS hi, CASE WHEN edge_id IN (SELECT edge_id FROM pos) THEN 'segment' ELSE 'edge' END AS kind FROM (SELECT edge_id, o AS lo, lead(o) OVER (PARTITION BY edge_id ORDER BY o) AS hi FROM (SELECT edge_id, offs AS o FROM pos UNION SELECT edge_id, 0 FROM e UNION SELECT edge_id, w FROM e)) WHERE hi IS NOT NULL"


@query(O.sql(*CROWDED, select=SEGMENTS_SQL))
def segments(spark, sf_dir):
    return overlay.segments(*crowded(spark, sf_dir))


@query(O.sql(*CROWDED, select='SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", (sum(mult) OVER (PARTITION BY edge_id ORDER BY offs))::BIGINT AS cum FROM pos'))
def edge_profile_counts(spark, sf_dir):
    profile = overlay.edge_profile(*crowded(spark, sf_dir))
    return profile.select("edge_id", F.explode(F.arrays_zip("offs", "cum")).alias("x")).select("edge_id", F.col("x.offs").alias("offset"), F.col("x.cum").alias("cum"))


# ---- distances and pairs ---------------------------------------------------------------------------------------------

REACH_SQL = O.sql(O.grid(), O.INC, O.reach(T), select="SELECT src, loc, d FROM rm")


@query(REACH_SQL)
def location_reach(spark, sf_dir):
    return reach.bounded(layouts.grid(spark, sf_dir), T, strategy="relax")


@query(REACH_SQL)
def location_reach_broadcast(spark, sf_dir):
    return reach.bounded(layouts.grid(spark, sf_dir), T, strategy="broadcast")


@query(REACH_SQL)
def location_reach_cells(spark, sf_dir):
    return reach.bounded(layouts.grid(spark, sf_dir), T, strategy="cells")


PAIRS = [
    O.reach(T),
    "cand AS (SELECT a.edge_id AS e1, i.edge_id AS f, min(CASE WHEN a.side = 'p' AND i.side = 'p' THEN d END) AS dpp, min(CASE WHEN a.side = 'p' AND i.side = 'q' THEN d END) AS dpq, min(CASE WHEN a.side = 'q' AND i.side = 'p' THEN d END) AS dqp, min(CASE WHEN a.side = 'q' AND i.side = 'q' THEN d END) AS dqq FROM inc a JOIN rm ON rm.src = a.loc JOIN inc i ON i.loc = rm.loc WHERE a.edge_id <> i.edge_id AND a.edge_id IN (SELECT edge_id FROM pos) GROUP BY ALL)",
    f"cats AS (SELECT e1, f, d_min, d_min + a.w + b.w AS d_max, b.w AS w_f, coalesce((SELECT sum(mult) FROM pos WHERE pos.edge_id = f), 0)::BIGINT AS n_f, CASE WHEN d_min + a.w + b.w <= {T} THEN 1 WHEN d_min > {T} THEN 2 ELSE 3 END AS cat FROM (SELECT *, least(dpp, dpq, dqp, dqq) AS d_min FROM cand) c JOIN e a ON a.edge_id = e1 JOIN e b ON b.edge_id = f)",
]


@query(O.sql(*PLANTED, PAIRS, select="SELECT e1::BIGINT AS e, f::BIGINT AS f, d_min, d_max, n_f, w_f, cat FROM cats"))
def edge_pairs_category(spark, sf_dir):
    return fixed.categorised_pairs(*planted(spark, sf_dir), T)[0].select("e", "f", "d_min", "d_max", "n_f", "w_f", "cat")


@query(O.sql(*PLANTED, PAIRS, select="SELECT e1::BIGINT AS e, sum(n_f)::BIGINT AS n, sum(w_f)::BIGINT AS len FROM cats WHERE cat = 1 GROUP BY ALL"))
def pairs_folded(spark, sf_dir):
    return fixed.fold_full(fixed.categorised_pairs(*planted(spark, sf_dir), T)[0])


@query(O.sql(*PLANTED, PAIRS, select="SELECT cat, count(*) AS pairs, sum(n_f)::BIGINT AS events FROM cats GROUP BY ALL"))
def cost_counters(spark, sf_dir):
    return measure.pair_counters(*planted(spark, sf_dir), T)


MOVES = f"""keyed AS (SELECT e1, f, offs, w_f, greatest(-1, least(w_f, {T} - least(offs + coalesce(dpp, 1000000000), a.w - offs + coalesce(dqp, 1000000000)))) AS up,
  greatest(-1, least(w_f, w_f - 1 - {T} + least(offs + coalesce(dpq, 1000000000), a.w - offs + coalesce(dqq, 1000000000)))) AS down FROM cats JOIN cand USING (e1, f) JOIN e a ON a.edge_id = e1 JOIN pos ON pos.edge_id = e1 WHERE cat = 3),
  profile AS (SELECT edge_id, offs, row_number() OVER (PARTITION BY edge_id ORDER BY offs) AS place FROM pos),
  stood AS (SELECT e1, f, x.offs, side, coalesce(p.place, 0) AS place FROM (SELECT e1, f, offs, unnest([1, 2]) AS side, unnest([up, down]) AS key FROM keyed) x ASOF LEFT JOIN profile p ON p.edge_id = x.f AND x.key >= p.offs),
  moved AS (SELECT coalesce(sum(abs(place - was)), 0)::BIGINT AS moves FROM (SELECT place, lag(place) OVER (PARTITION BY e1, f, side ORDER BY offs) AS was FROM stood))"""
COUNTERS_SQL = f"""SELECT (SELECT count(DISTINCT edge_id) FROM pos) AS edges, count(*) FILTER (cat = 1) AS full, count(*) FILTER (cat = 3) AS partial,
  (2 * coalesce(sum(CASE WHEN cat = 3 THEN k END), 0))::BIGINT AS probes, (SELECT moves FROM moved) AS moves,
  (SELECT count(*) FROM rm JOIN (SELECT p AS s FROM e WHERE edge_id IN (SELECT edge_id FROM pos) UNION ALL SELECT q FROM e WHERE edge_id IN (SELECT edge_id FROM pos)) ON src = s) AS settled,
  (SELECT count(DISTINCT edge_id) FROM pos) * ((SELECT m FROM tot) - 1) - count(*) AS pruned
  FROM cats JOIN (SELECT edge_id, count(*) AS k FROM pos GROUP BY ALL) c ON c.edge_id = e1"""


@query(O.sql(*PLANTED, PAIRS, MOVES, select=COUNTERS_SQL))
def cost_counters_kernel(spark, sf_dir):
    return measure.counters(*planted(spark, sf_dir), T)


@query(O.sql(*CROWDED, select='SELECT a.edge_id::BIGINT AS edge_id, a.offs::BIGINT AS "offset", sum(b.mult)::BIGINT AS n, (least(a.offs + 50, any_value(w)) - greatest(a.offs - 50, 0))::BIGINT AS len FROM pos a JOIN pos b ON a.edge_id = b.edge_id AND abs(a.offs - b.offs) <= 50 JOIN e ON e.edge_id = a.edge_id GROUP BY a.edge_id, a.offs'))
def own_edge_window(spark, sf_dir):
    return fixed.own_edge(*crowded(spark, sf_dir), 50).select("edge_id", "offset", "n", "len")


# ---- fixed radius ----------------------------------------------------------------------------------------------------

LOCAL_SQL = O.sql(*PLANTED, O.local(T), select='SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", mult, n, len FROM loc_stat')


WIDE_SQL = O.sql(*PLANTED, O.local(T_WIDE), select='SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", mult, n, len FROM loc_stat')


def _local(name: str, **options):
    """At the default radius; one exploration per event is run at a smaller one."""
    t, sql = (T, LOCAL_SQL) if options["method"] == "event_traversal" else (T_WIDE, WIDE_SQL)

    def run(spark, sf_dir):
        return fixed.local_stat(*planted(spark, sf_dir), t, **options)

    run.__name__ = name
    query(sql)(run)


for _name, _options in (
    ("local_stat_sweep", {"method": "edge_sweep"}), ("local_stat_batch", {"method": "edge_batch"}), ("local_stat_relational", {"method": "relational"}),
    ("local_stat_traversal", {"method": "event_traversal"}), ("local_stat_share", {"method": "neighbour_share"}), ("local_stat_share_near", {"method": "neighbour_share_near"}), ("local_stat_cells", {"method": "edge_sweep", "plan": "cells", "n_cells": 6}),
    ("local_stat_no_categories", {"method": "edge_sweep", "categories": False}),
):
    _local(_name, **_options)


@query(O.sql(*PLANTED, O.local(T), select='SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", mult, n - 1 AS n, len FROM loc_stat'))
def local_stat_without_centre(spark, sf_dir):
    return fixed.local_stat(*planted(spark, sf_dir), T, centre="exclude")


SIG_SQL = f'SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", n, len, round((n * L)::DOUBLE / (V - 1), 6) AS k, round((L * len)::DOUBLE * (1 - len::DOUBLE / L) / (V - 1), 6) AS var, round(z, 6) AS z, round({O.cdf("z")}, 6) AS sig, round(len + {Z} * sqrt((L * len)::DOUBLE * (1 - len::DOUBLE / L) / (V - 1)), 6) AS k_alpha FROM st'


def _finalised(spark, sf_dir, t=T, layout=planted, **options):
    net, pos = layout(spark, sf_dir)
    return stat.finalise(fixed.local_stat(net, pos, t, **options), stat.network_totals(net, pos))


@query(O.sql(*PLANTED, O.local(T), O.scored(), select=SIG_SQL))
def significance_table(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    totals = stat.network_totals(net, pos)
    out = stat.finalise(fixed.local_stat(net, pos, T), totals).crossJoin(F.broadcast(totals.select("total_len", "n_events")))
    out = out.withColumn("k_alpha", stat.k_quantile(F.col("len"), ALPHA, F.col("total_len"), F.col("n_events")))
    return rounded(out.select("edge_id", "offset", "n", "len", "k", "var", "z", "sig", "k_alpha"), "k", "var", "z", "sig", "k_alpha")


BINOMIAL_SQL = """SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", round(CASE WHEN n < 2 THEN 0.0 WHEN len <= 0 OR n - 2 >= V - 1 THEN 1.0 WHEN len >= L THEN 0.0 ELSE least(1.0, list_sum(list_transform(range(0, n - 1),
  lambda i: exp(lgamma(V::DOUBLE) - lgamma(i + 1.0) - lgamma(V - i::DOUBLE) + i * ln(len::DOUBLE / L) + (V - 1 - i) * ln(1 - len::DOUBLE / L))))) END, 6) AS sig_binomial FROM loc_stat, tot, vn"""


@query(O.sql(*PLANTED, O.local(T), O.VN, select=BINOMIAL_SQL))
def significance_binomial(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    totals = stat.network_totals(net, pos)
    return rounded(stat.binomial_significance(stat.finalise(fixed.local_stat(net, pos, T), totals), totals).select("edge_id", "offset", "sig_binomial"), "sig_binomial")


HOT = f"hot AS (SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS offs, mult, n, len, z FROM st WHERE z > {Z})"


@query(O.sql(*PLANTED, O.local(T_WIDE), O.scored(), HOT, select='SELECT edge_id, offs AS "offset", mult, n, len, round(z, 6) AS z FROM hot'))
def hotspots_fixed(spark, sf_dir):
    return rounded(fixed.hotspots(*planted(spark, sf_dir), T_WIDE, ALPHA).select("edge_id", "offset", "mult", "n", "len", "z"), "z")


def by_alpha_sql(extra: str = "") -> str:
    return " UNION ALL ".join(f"SELECT {extra}{a}::DOUBLE AS alpha, sum(mult)::BIGINT AS events, coalesce(sum(CASE WHEN z > {stat.z_of(a)!r} THEN mult END), 0)::BIGINT AS hotspots FROM st" for a in ALPHAS)


@query(O.sql(*PLANTED, O.local(T), O.scored(), select=by_alpha_sql()))
def hotspots_alpha_sweep(spark, sf_dir):
    return measure.by_alpha(_finalised(spark, sf_dir), list(ALPHAS)).select("alpha", "events", "hotspots")


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def _count_at(ts: tuple[int, ...], *layout) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({O.sql(*layout, O.local(t), O.scored(), select=f'SELECT {t}::BIGINT AS t, count(*) AS positions, sum(mult)::BIGINT AS hotspots, sum(n)::BIGINT AS n_sum, sum(len)::BIGINT AS len_sum FROM st WHERE z > {Z}')})" for t in ts)


METHODS = ("edge_sweep", "edge_batch", "neighbour_share")
RADII = (200, 400, 600, 800, 1000)


def by_method(sql: str) -> str:
    """The same rows for every method: what differs is the time they take."""
    return f"SELECT * FROM ({sql}), (SELECT unnest({list(METHODS)!r}) AS method)"


def _sweep_radius(spark, sf_dir, ts, layout, methods=METHODS):
    net, pos = layout(spark, sf_dir)
    return fixed.counted(net, pos, [(t, m) for t in ts for m in methods], ALPHA)


@query(by_method(_count_at(RADII, *PLANTED)))
def hotspots_radius_sweep(spark, sf_dir):
    return _sweep_radius(spark, sf_dir, RADII, planted)


@query(by_method(_count_at(RADII, *UNIFORM)))
def hotspots_radius_sweep_uniform(spark, sf_dir):
    return _sweep_radius(spark, sf_dir, RADII, uniform)


@query(_count_at((200, 400), *CROWDED))
def hotspots_radius_sweep_crowded(spark, sf_dir):
    return _sweep_radius(spark, sf_dir, (200, 400), crowded, ("edge_sweep",)).drop("method")


@query()
def hotspots_radius_sweep_crowded_wide(spark, sf_dir):
    """The wider radii, for which the twin's pairs of places take too much memory."""
    return _sweep_radius(spark, sf_dir, (600, 800, 1000), crowded, ("edge_sweep", "edge_batch"))


@query(" UNION ALL ".join(f"SELECT * FROM ({O.sql(*PLANTED, O.local(t), O.scored(), select=f'SELECT {t}::BIGINT AS t, * FROM ({by_alpha_sql()})')})" for t in RADII))
def hotspots_alpha_by_radius(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    pos = cut(pos)
    found = stat.finalise(fixed.local_stats(net, pos, [(t, "edge_sweep") for t in RADII]), stat.network_totals(net, pos))
    return measure.by_alpha(found, list(ALPHAS), "t").select("t", "alpha", "events", "hotspots")


@query(O.sql(*UNIFORM, O.local(T), select="SELECT sum(n * mult)::BIGINT AS n_sum, sum(mult)::BIGINT AS n_events, round(sum(n * mult)::DOUBLE / sum(mult), 6) AS n_mean FROM loc_stat"))
def global_statistic(spark, sf_dir):
    return rounded(stat.global_statistic(fixed.local_stat(*uniform(spark, sf_dir), T)), "n_mean")


ISO_SQL = """SELECT edge_id::BIGINT AS edge_id, sum(least(w, part))::BIGINT AS covered FROM (
  SELECT i.edge_id, any_value(i.w) AS w, sum(600 - d) AS part FROM (SELECT loc, min(d) AS d FROM (SELECT rm.loc, d + 10 AS d FROM rm JOIN e ON e.p = rm.src WHERE e.edge_id = 100 UNION ALL SELECT rm.loc, d + w - 10 FROM rm JOIN e ON e.q = rm.src WHERE e.edge_id = 100) GROUP BY loc) r JOIN inc i ON i.loc = r.loc WHERE d < 600 AND i.edge_id <> 100 GROUP BY i.edge_id
  UNION ALL SELECT edge_id, w, w FROM e WHERE edge_id = 100) GROUP BY ALL"""


@query(O.sql(O.grid(), O.INC, O.reach(T_WIDE), select=ISO_SQL))
def isodistance_one(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    return fixed.isodistance(net, pos, 100, 10, T_WIDE).groupBy("edge_id").agg(F.sum(F.col("hi") - F.col("lo")).alias("covered"))


@query(O.sql(*SMALL, O.ladders(), select='SELECT xe::BIGINT AS edge_id, xo::BIGINT AS "offset", ye::BIGINT AS edge_id2, yo::BIGINT AS offset2, m AS mult2, d FROM dist WHERE d <= 300'))
def event_distances(spark, sf_dir):
    net, pos = small(spark, sf_dir)
    to_location = reach.event_to_location(pos, net, reach.bounded(net, 300), 300)
    return reach.event_to_event(pos, net, to_location, 300)


# ---- free radius -----------------------------------------------------------------------------------------------------


def _radius_sql(rungs: str, gate: str) -> str:
    return O.sql(*SMALL, O.ladders(), O.climb(rungs), select=f'SELECT edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", radius, n, len, round(z, 6) AS z, steps FROM ({O.radius_rows(rungs, gate, ALPHA)})')


def _radii(df: DataFrame) -> DataFrame:
    return rounded(df.select("edge_id", "offset", "radius", "n", "len", "z", "steps"), "z")


@query(_radius_sql(O.EXACT_RUNGS, "final"))
def exact_radius(spark, sf_dir):
    return _radii(free.exact_radius(*small(spark, sf_dir), ALPHA))


@query(_radius_sql(O.EXACT_RUNGS, "final"))
def exact_radius_cells(spark, sf_dir):
    return _radii(free.exact_radius(*small(spark, sf_dir), ALPHA, plan="cells", n_cells=3))


@query(_radius_sql(O.PROFILE_RUNGS, "final"))
def exact_radius_nearest_start(spark, sf_dir):
    return _radii(free.exact_radius(*small(spark, sf_dir), ALPHA, start="nearest_event"))


GLOBAL_SQL = O.sql(*SMALL, O.ladders(), O.climb(O.EXACT_RUNGS), select=f'SELECT xe::BIGINT AS edge_id, xo::BIGINT AS "offset", t AS radius, n, len, round(z, 6) AS z FROM (SELECT *, row_number() OVER (PARTITION BY xe, xo ORDER BY z DESC NULLS LAST, t) AS r FROM up) WHERE r = 1 AND z > {Z}')


@query(GLOBAL_SQL)
def radius_global_peak(spark, sf_dir):
    return rounded(free.exact_radius(*small(spark, sf_dir), ALPHA, peak="global").select("edge_id", "offset", "radius", "n", "len", "z"), "z")


@query(O.sql(*SMALL, O.ladders(), O.climb(O.PROFILE_RUNGS), select='SELECT xe::BIGINT AS edge_id, xo::BIGINT AS "offset", t AS radius, n, len, round(z, 6) AS z FROM up'))
def radius_profile(spark, sf_dir):
    return rounded(free.radius_profile(*small(spark, sf_dir)).select("edge_id", "offset", "radius", "n", "len", "z"), "z")


@query("SELECT * FROM (" + O.sql(O.ring(), select="SELECT edge_id::BIGINT AS edge_id, w AS start_t FROM e") + ")")
def start_radius(spark, sf_dir):
    return free.start_radius(layouts.ring(spark, sf_dir))


GATE = "initial"
STEP_SQL = _radius_sql(O.STEP_RUNGS, GATE)


def _step(name: str, oracle: str | None, **options):
    def run(spark, sf_dir):
        return _radii(free.step_radius(*small(spark, sf_dir), ALPHA, **options))

    run.__name__ = name
    query(oracle)(run)


_step("step_radius", STEP_SQL)
_step("step_radius_batch", STEP_SQL, engine="edge_batch")
_step("step_radius_share", STEP_SQL, engine="neighbour_share")
_step("step_radius_cells", STEP_SQL, plan="cells", n_cells=3)
_step("step_radius_final_gate", _radius_sql(O.STEP_RUNGS, "final"), gate="final")
NEAREST_RUNGS = "SELECT DISTINCT xe, xo, w + d AS t FROM (SELECT pos.edge_id AS xe, pos.offs AS xo, e.w, rm.loc, min(rm.d) AS d FROM pos JOIN e USING (edge_id) JOIN rm ON rm.src = e.p OR rm.src = e.q GROUP BY ALL)"
_step("step_radius_nearest_anchor", _radius_sql(NEAREST_RUNGS, "initial"), anchor="nearest")

SCAN = [*O.ladders(), *O.climb(O.PROFILE_RUNGS), f"sc AS (SELECT *, {O.LLR} AS score FROM (SELECT xe, xo, t, n, len FROM up), tot, vn)"]


@query(O.sql(*SMALL, SCAN, select='SELECT edge_id, "offset", radius, n, len, round(score, 6) AS score FROM (SELECT xe::BIGINT AS edge_id, xo::BIGINT AS "offset", t AS radius, n, len, score, row_number() OVER (PARTITION BY xe, xo ORDER BY score DESC, t) AS r FROM sc) WHERE r = 1'))
def likelihood_scan(spark, sf_dir):
    return rounded(free.likelihood_scan(*small(spark, sf_dir), force=True).select("edge_id", "offset", "radius", "n", "len", "score"), "score")


@query(O.sql(*SMALL, SCAN, select='SELECT xe::BIGINT AS edge_id, xo::BIGINT AS "offset", t AS radius, n, len, round(score, 6) AS score FROM sc'))
def likelihood_all_radii(spark, sf_dir):
    return rounded(free.likelihood_scan(*small(spark, sf_dir), all_radii=True, force=True).select("edge_id", "offset", "radius", "n", "len", "score"), "score")


TRIAL_KEYS = "(SELECT range || '|{k}' AS id FROM range(0, (SELECT count(*) FROM customer)))"


def _trial_sql(k: int) -> str:
    events = [O.INC, O.LINED, O.TOT, f"ev AS ({O._along('', TRIAL_KEYS.format(k=k), 'id')})", O.POS]
    return O.sql(O.ring(), events, SCAN, select=f"SELECT {k}::INTEGER AS trial, round(max(score), 6) AS score FROM sc")


@query(" UNION ALL ".join(f"SELECT * FROM ({_trial_sql(k)})" for k in range(2)))
def likelihood_trials(spark, sf_dir):
    net, pos = small(spark, sf_dir)
    return rounded(free.trial_scores(net, int(pos.agg(F.sum("mult")).first()[0]), 2), "score")


TRIALS = 19
HIGHS = f"CREATE_HIGHS AS (SELECT * FROM ({' UNION ALL '.join(f'SELECT * FROM ({_trial_sql(k)})' for k in range(TRIALS))}))".replace("CREATE_HIGHS", "highs").replace("round(max(score), 6)", "max(score)")
BEST = "best AS (SELECT * FROM (SELECT xe::BIGINT AS edge_id, xo::BIGINT AS offs, t AS radius, n, len, score, row_number() OVER (PARTITION BY xe, xo ORDER BY score DESC, t) AS r FROM sc) WHERE r = 1)"


@query(O.sql(*SMALL, SCAN, [BEST, HIGHS], select=f'SELECT edge_id, offs AS "offset", radius, n, len, round(score, 6) AS score, round(sig, 6) AS sig FROM (SELECT *, 1 - (1 + (SELECT count(*) FROM highs h WHERE h.score >= best.score)) / {TRIALS + 1}::DOUBLE AS sig FROM best) WHERE sig > {ALPHA}'))
def likelihood_significant(spark, sf_dir):
    return rounded(free.likelihood_scan(*small(spark, sf_dir), ALPHA, trials=TRIALS, force=True).select("edge_id", "offset", "radius", "n", "len", "score", "sig"), "score", "sig")


BOTH = [*O.ladders(), *O.climb(O.EXACT_RUNGS), f"tru AS ({O.radius_rows(O.EXACT_RUNGS, 'final', ALPHA)})"]
BOTH2 = [*BOTH, *O.climb(O.STEP_RUNGS, "2"), f"cal AS ({O.radius_rows(O.STEP_RUNGS, 'initial', ALPHA, '2')})"]
ERROR_SQL = 'SELECT sum(mult)::BIGINT AS n, round(sum(mult * abs(c.radius - g.radius)::DOUBLE / greatest(c.radius, g.radius)) / sum(mult), 6) AS error, round(sum(CASE WHEN c.radius = g.radius THEN mult ELSE 0 END)::DOUBLE / sum(mult), 6) AS same FROM cal c JOIN tru g USING (edge_id, offs) JOIN pos USING (edge_id, offs)'
COVER_SQL = "SELECT count(*) FILTER (g.edge_id IS NULL) AS only_calc, count(*) FILTER (c.edge_id IS NULL) AS only_truth, count(*) FILTER (c.edge_id IS NOT NULL AND g.edge_id IS NOT NULL) AS both FROM cal c FULL JOIN tru g ON c.edge_id = g.edge_id AND c.offs = g.offs"


@query(O.sql(*SMALL, BOTH2, select=ERROR_SQL))
def radius_error(spark, sf_dir):
    net, pos = small(spark, sf_dir)
    return rounded(measure.radius_error(free.step_radius(net, pos, ALPHA), free.exact_radius(net, pos, ALPHA)), "error", "same")


@query(O.sql(*SMALL, BOTH2, select=COVER_SQL))
def coverage(spark, sf_dir):
    net, pos = small(spark, sf_dir)
    return measure.coverage(free.step_radius(net, pos, ALPHA), free.exact_radius(net, pos, ALPHA))


BOTH3 = [*BOTH2, *O.climb(O.PROFILE_RUNGS, "3"), f"sc AS (SELECT *, {O.LLR} AS score FROM (SELECT xe, xo, t, n, len FROM up3), tot, vn)", BEST]


def _errors_sql(columns: str = "") -> str:
    by = ERROR_SQL.removeprefix("SELECT ")
    return " UNION ALL ".join(f"SELECT {columns}'{name}' AS method, {by.replace('FROM cal c', f'FROM {table} c')}" for name, table in (("step", "cal"), ("scan", "best")))


@query(O.sql(*SMALL, BOTH3, select=_errors_sql()))
def accuracy_step_and_scan(spark, sf_dir):
    """Radius error of the step search and of the exhaustive scan, both against the exact radii."""
    return _accuracy(*small(spark, sf_dir))


def _accuracy(net, pos, baseline: bool = False, scan: DataFrame | None = None):
    pos = once(pos)
    truth, *steps = free.compared(net, pos, ALPHA, ("edge_sweep", "neighbour_share") if baseline else ("edge_sweep",))
    found = dict(zip(("step", "step_on_share"), steps)) | {"scan": free.likelihood_scan(net, pos, force=True) if scan is None else scan}
    return rounded(_union([measure.radius_error(df, truth).withColumn("method", F.lit(name)) for name, df in found.items()]), "error", "same")


def _accuracies(net, events, baseline: bool = False):
    """:func:`_accuracy` for growing samples of the events; the scans of all of them take one pass."""
    some = [cut(overlay.positions(layouts.sample(events, "event_id", s))) for s in SHARES]
    scans = free.likelihood_scans(net, some)
    return _union([_accuracy(net, pos, baseline, scan).withColumn("share", F.lit(s)) for s, pos, scan in zip(SHARES, some, scans, strict=True)])


def _sampled(percent: int) -> str:
    return O.sql(O.ring(), O.small_customers(percent), BOTH3, select=_errors_sql(f"{percent}::INTEGER AS share, "))


SHARES = (20, 40, 60, 80, 100)


@query(" UNION ALL ".join(f"SELECT * FROM ({_sampled(s)})" for s in SHARES))
def free_event_sweep_ring(spark, sf_dir):
    """Radius errors of the step search and of the exhaustive scan as events grow, on the ring."""
    net = written(layouts.ring(spark, sf_dir))
    return _accuracies(net, cut(layouts.small_customers(spark, sf_dir, net)))


STEPS_SQL = " UNION ALL ".join(f"SELECT '{name}' AS method, count(*) AS positions, sum(steps)::BIGINT AS steps, max(steps)::BIGINT AS most FROM {table}" for name, table in (("exact", "tru"), ("step", "cal")))


@query(O.sql(*SMALL, BOTH2, select=STEPS_SQL))
def search_steps(spark, sf_dir):
    """Radii that the searches look at for each hotspot."""
    net, pos = small(spark, sf_dir)
    pos = cut(pos)
    rows = {"exact": free.exact_radius(net, pos, ALPHA), "step": free.step_radius(net, pos, ALPHA)}
    return _union([df.agg(F.count(F.lit(1)).alias("positions"), F.sum("steps").alias("steps"), F.max("steps").alias("most")).withColumn("method", F.lit(m)) for m, df in rows.items()])


# ---- free radius on all planted events of the grid, too many for SQL twins: those are above, for all customers on the ring --


@query()
def whole_exact_radius(spark, sf_dir):
    return _radii(free.exact_radius(*planted(spark, sf_dir), ALPHA))


@query()
def whole_exact_radius_nearest_start(spark, sf_dir):
    return _radii(free.exact_radius(*planted(spark, sf_dir), ALPHA, start="nearest_event"))


def _whole_step(name: str, **options):
    def run(spark, sf_dir):
        return _radii(free.step_radius(*planted(spark, sf_dir), ALPHA, **options))

    run.__name__ = name
    query()(run)


_whole_step("whole_step_radius")
_whole_step("whole_step_radius_batch", engine="edge_batch")
_whole_step("whole_step_radius_final_gate", gate="final")
_whole_step("whole_step_radius_nearest_anchor", anchor="nearest")


def _whole_both(spark, sf_dir):
    exact, step = free.compared(*planted(spark, sf_dir), ALPHA)
    return step, exact


@query()
def whole_radius_error(spark, sf_dir):
    return rounded(measure.radius_error(*_whole_both(spark, sf_dir)), "error", "same")


@query()
def whole_coverage(spark, sf_dir):
    return measure.coverage(*_whole_both(spark, sf_dir))


@query()
def whole_free_alpha_sweep(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    pos = cut(pos)
    return free.step_levels(net, pos, ALPHAS)


@query()
def whole_event_distances(spark, sf_dir):
    return reach.event_pairs(*planted(spark, sf_dir), 300)


# ---- measures and reports --------------------------------------------------------------------------------------------

RECOVERY_SQL = f"SELECT (SELECT count(*) FROM pl) AS planted, count(*) AS hotspots, count(pl.edge_id) AS on_planted, count(DISTINCT pl.edge_id) AS found, round(count(DISTINCT pl.edge_id)::DOUBLE / (SELECT count(*) FROM pl), 6) AS recall, round(count(pl.edge_id)::DOUBLE / count(*), 6) AS precision FROM hot LEFT JOIN pl USING (edge_id)"
PL = "pl AS (SELECT DISTINCT edge_id FROM inc WHERE loc IN (SELECT range * ((SELECT count(*) FROM loc) // 20) + (SELECT count(*) FROM loc) // 40 FROM range(20)))"


@query(O.sql(*PLANTED, O.local(T), O.scored(), HOT, PL, select=RECOVERY_SQL))
def planted_recovery(spark, sf_dir):
    net, pos = planted(spark, sf_dir)
    return rounded(measure.recovery(fixed.hotspots(net, pos, T, ALPHA), layouts.planted_edges(net)), "recall", "precision")


CALIBRATION = [O.VN, f"st AS (SELECT c AS centre, mult, {O.z_sql('n', 'len')} AS z FROM (SELECT mult, n - c AS n, len, c FROM loc_stat, (SELECT unnest([0, 1]) AS c)), tot, vn)"]


@query(O.sql(*UNIFORM, O.local(T), CALIBRATION, select=f"SELECT CASE centre WHEN 0 THEN 'include' ELSE 'exclude' END AS centre, {ALPHA}::DOUBLE AS alpha, round(sum(CASE WHEN z > {Z} THEN mult ELSE 0 END)::DOUBLE / sum(mult), 6) AS share FROM st GROUP BY ALL"))
def calibration_share(spark, sf_dir):
    frames = [measure.calibration(_finalised(spark, sf_dir, T, uniform, centre=c), [ALPHA]).withColumn("centre", F.lit(c)) for c in ("include", "exclude")]
    return rounded(_union(frames), "share")


CLICKS = (O.grid(), O.clicks())


def _clicks(spark, sf_dir):
    net = layouts.grid(spark, sf_dir)
    return net, layouts.clicks(spark, sf_dir, net)


def _click_hotspots(spark, sf_dir):
    net, events = _clicks(spark, sf_dir)
    return net, events, fixed.hotspots(net, overlay.positions(events), T, ALPHA)


NATION = "lab AS (SELECT n_regionkey AS region, n_name AS nation, hot.* FROM hot JOIN e USING (edge_id) JOIN customer ON c_custkey = p JOIN nation ON n_nationkey = c_nationkey)"


@query(O.sql(*CLICKS, O.local(T), O.scored(), HOT, NATION, select="SELECT region, nation, count(*) AS positions, sum(mult)::BIGINT AS events FROM lab GROUP BY ROLLUP (region, nation)"))
def hotspots_by_nation_rollup(spark, sf_dir):
    net, _, hot = _click_hotspots(spark, sf_dir)
    return report.rollup(report.with_nation(hot, net, load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")), "region", "nation")


TYPED = "typed AS (SELECT n_name AS nation, event_type, 1::BIGINT AS mult FROM hot JOIN ev ON ev.edge_id = hot.edge_id AND ev.offs = hot.offs JOIN e ON e.edge_id = hot.edge_id JOIN customer ON c_custkey = p JOIN nation ON n_nationkey = c_nationkey)"


def _typed(spark, sf_dir):
    net, events, hot = _click_hotspots(spark, sf_dir)
    labelled = report.with_nation(hot.drop("mult"), net, load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation"))
    return overlay.expand(labelled.select("edge_id", "offset", "nation"), events).withColumn("mult", F.lit(1).cast("long"))


@query(O.sql(*CLICKS, O.local(T), O.scored(), HOT, TYPED, select="SELECT nation, event_type, count(*) AS positions, sum(mult)::BIGINT AS events FROM typed GROUP BY CUBE (nation, event_type)"))
def hotspots_by_type_cube(spark, sf_dir):
    return report.cube(_typed(spark, sf_dir), "nation", "event_type")


@query(O.sql(*CLICKS, O.local(T), O.scored(), HOT, TYPED, select="SELECT event_type, nation, count(*) AS positions, sum(mult)::BIGINT AS events FROM typed GROUP BY GROUPING SETS ((nation), (event_type), ())"))
def hotspots_grouping_sets(spark, sf_dir):
    return report.grouping_sets(_typed(spark, sf_dir), [["nation"], ["event_type"], []])


PLANTED_HOT = (*PLANTED, O.local(T), O.scored(), HOT)


def _planted_hot(spark, sf_dir, **options):
    net, pos = planted(spark, sf_dir)
    return net, pos, fixed.hotspots(net, pos, T, ALPHA, **options)


@query(O.sql(*PLANTED_HOT, select='SELECT edge_id, offs AS "offset", n, len, round(z, 6) AS z FROM hot ORDER BY hot.z DESC, edge_id, offs LIMIT 25'))
def topk(spark, sf_dir):
    return rounded(report.strongest(_planted_hot(spark, sf_dir)[2], 25).select("edge_id", "offset", "n", "len", "z"), "z")


@query(O.sql(*PLANTED_HOT, NATION, select='SELECT nation, edge_id, offs AS "offset", n, place FROM (SELECT *, row_number() OVER (PARTITION BY nation ORDER BY z DESC, edge_id, offs) AS place FROM lab) WHERE place <= 3'))
def topk_per_nation(spark, sf_dir):
    net, _, hot = _planted_hot(spark, sf_dir)
    labelled = report.with_nation(hot, net, load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation"))
    return report.strongest_per(labelled, "nation", 3).select("nation", "edge_id", "offset", "n", "place")


@query(O.sql(*PLANTED_HOT, NATION, select='SELECT nation, edge_id, offs AS "offset", n, rank() OVER k AS rank, dense_rank() OVER k AS dense_rank, ntile(4) OVER (PARTITION BY nation ORDER BY n DESC, edge_id, offs) AS quarter FROM lab WINDOW k AS (PARTITION BY nation ORDER BY n DESC)'))
def rank_variants(spark, sf_dir):
    net, _, hot = _planted_hot(spark, sf_dir)
    return report.ranks(report.with_nation(hot, net, load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")), "nation")


@query(O.sql(*PLANTED_HOT, select="SELECT count(*) AS both, 0::BIGINT AS only_first, 0::BIGINT AS only_second, count(*) AS either FROM hot"))
def method_agreement_setops(spark, sf_dir):
    a, b = (cut(_planted_hot(spark, sf_dir, method=m)[2].select("edge_id", "offset", "n", "len")) for m in ("edge_sweep", "edge_batch"))
    return report.agreement(a, b)


@query(O.sql(*PLANTED_HOT, select='SELECT id AS event_id, ev.edge_id::BIGINT AS edge_id, ev.offs::BIGINT AS "offset" FROM ev WHERE NOT EXISTS (SELECT 1 FROM hot WHERE hot.edge_id = ev.edge_id AND hot.offs = ev.offs)'))
def events_without_hotspot(spark, sf_dir):
    net = layouts.grid(spark, sf_dir)
    events = layouts.planted_orders(spark, sf_dir, net)
    return report.without_hotspot(events, fixed.hotspots(net, overlay.positions(events), T, ALPHA)).select("event_id", "edge_id", "offset")


@query(O.sql(*PLANTED_HOT, select="SELECT edge_id::BIGINT AS edge_id, p, q, w FROM e WHERE EXISTS (SELECT 1 FROM hot WHERE hot.edge_id = e.edge_id)"))
def edges_with_hotspot(spark, sf_dir):
    net, _, hot = _planted_hot(spark, sf_dir)
    return report.edges_with_hotspot(net, hot)


def _iso(name: str, edge: int, offset: int, t: int) -> list[str]:
    return [
        f"{name}_at AS (SELECT loc, min(d) AS d FROM (SELECT rm.loc, d + {offset} AS d FROM rm JOIN e ON e.p = rm.src WHERE edge_id = {edge} UNION ALL SELECT rm.loc, d + w - {offset} FROM rm JOIN e ON e.q = rm.src WHERE edge_id = {edge}) GROUP BY loc)",
        f"{name}_ab AS (SELECT i.edge_id, any_value(i.w) AS w, coalesce(max(CASE WHEN side = 'p' THEN {t} - d END), 0) AS a, coalesce(max(CASE WHEN side = 'q' THEN {t} - d END), 0) AS b FROM {name}_at r JOIN inc i ON i.loc = r.loc WHERE d < {t} GROUP BY i.edge_id)",
        f"{name} AS (SELECT edge_id, 0 AS lo, w AS hi FROM {name}_ab WHERE a + b >= w UNION ALL SELECT edge_id, 0, a FROM {name}_ab WHERE a + b < w AND a > 0 UNION ALL SELECT edge_id, w - b, w FROM {name}_ab WHERE a + b < w AND b > 0)",
    ]


@query(O.sql(O.grid(), O.INC, O.reach(400), _iso("ia", 100, 10, 400), _iso("ib", 104, 10, 400), select="SELECT ia.edge_id::BIGINT AS edge_id, greatest(ia.lo, ib.lo)::BIGINT AS lo, least(ia.hi, ib.hi)::BIGINT AS hi FROM ia JOIN ib ON ia.edge_id = ib.edge_id AND ia.lo < ib.hi AND ib.lo < ia.hi"))
def hotspot_overlap(spark, sf_dir):
    return report.overlap(*planted(spark, sf_dir), (100, 10), (104, 10), 400)


@query(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(), O.lines_of_orders(where=f'''WHERE l_returnflag = '{flag}' '''), O.local(100), O.scored(), HOT, select=f'''SELECT '{flag}' AS kind, count(*) AS positions, sum(mult)::BIGINT AS events FROM hot''')})" for flag in "ANR"))
def filtered_hotspots(spark, sf_dir):
    net = layouts.grid(spark, sf_dir)
    events = layouts.lines_of_orders(spark, sf_dir, net)
    frames = []
    for flag in "ANR":
        hot = fixed.hotspots(net, overlay.positions(events.filter(F.col("l_returnflag") == flag)), 100, ALPHA)
        frames.append(hot.agg(F.lit(flag).alias("kind"), F.count(F.lit(1)).alias("positions"), F.sum("mult").alias("events")))
    return _union(frames)


WEEKS = ("2024-01-01", "2024-01-08", "2024-01-15", "2024-01-22", "2024-01-29")


@query(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(), O.clicks(f'''WHERE date_trunc('week', ts) = DATE '{w}' '''), O.local(T), O.scored(), HOT, select=f'''SELECT '{w}' AS week, count(*) AS positions, coalesce(sum(mult), 0)::BIGINT AS events FROM hot''')})" for w in WEEKS))
def windowed_hotspots(spark, sf_dir):
    net, events = _clicks(spark, sf_dir)
    frames = []
    for w in WEEKS:
        hot = fixed.hotspots(net, overlay.positions(events.filter(F.date_trunc("week", "ts") == F.lit(w).cast("timestamp"))), T, ALPHA)
        frames.append(hot.agg(F.lit(w).alias("week"), F.count(F.lit(1)).alias("positions"), F.coalesce(F.sum("mult"), F.lit(0)).alias("events")))
    return _union(frames)


@query(O.sql(*CLICKS, select="""SELECT strftime(date_trunc('week', ts), '%Y-%m-%d') AS week, edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", count(*) AS mult FROM ev GROUP BY ALL"""))
def window_counts(spark, sf_dir):
    counts = windows.window_counts(_clicks(spark, sf_dir)[1].withColumn("ts", F.col("ts") - F.expr("INTERVAL 4 DAYS")), "ts", "7 days")
    # windows of seven days begin on a Thursday (the epoch); shifted by four days they are calendar weeks
    return counts.select(F.date_format(F.col("start") + F.expr("INTERVAL 4 DAYS"), "yyyy-MM-dd").alias("week"), "edge_id", "offset", "mult")


# ---- streams: the event table as a file stream, results through Parquet; a window counts once the watermark has closed it -----


def _click_stream(spark, sf_dir):
    table = load(spark, sf_dir, "events")
    net = layouts.grid(spark, sf_dir)
    stream = spark.readStream.schema(table.schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return net, layouts.clicks(spark, sf_dir, net, stream)


def _folder(spark) -> str:
    ready_checkpoints(spark)
    return f"{spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"


def _time(name: str):
    return F.date_format(name, "yyyy-MM-dd HH:mm:ss").alias(name)


def _days_on(df: DataFrame, days: int) -> DataFrame:
    """Windows of weeks begin on a Thursday (the epoch); events four days earlier make them calendar weeks."""
    return df.withColumn("ts", F.col("ts").cast("timestamp") - F.expr(f"INTERVAL {days} DAYS"))


LAST = "late AS (SELECT max(ts::TIMESTAMP) - INTERVAL 1 DAY AS closed FROM ev)"


@query(O.sql(*CLICKS, LAST, select="""SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", count(*) AS mult FROM (SELECT date_trunc('week', ts::TIMESTAMP)::TIMESTAMP AS w, edge_id, offs FROM ev), late WHERE w + INTERVAL 7 DAY <= closed GROUP BY ALL"""))
def stream_window_counts(spark, sf_dir):
    """Counts per position and calendar week."""
    _, events = _click_stream(spark, sf_dir)
    counts = windows.into_table(windows.window_counts(_days_on(events, 4), "ts", "7 days"), _folder(spark))
    return counts.withColumn("start", F.col("start") + F.expr("INTERVAL 4 DAYS")).select(_time("start"), "edge_id", "offset", "mult")


@query(O.sql(*CLICKS, LAST, select="""SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, edge_id::BIGINT AS edge_id, offs::BIGINT AS "offset", count(*) AS mult FROM (SELECT date_trunc('day', ts::TIMESTAMP)::TIMESTAMP - to_days(unnest([0, 1])) AS s, edge_id, offs FROM ev), late WHERE s + INTERVAL 2 DAY <= closed GROUP BY ALL"""))
def stream_sliding_counts(spark, sf_dir):
    """Counts per position in windows of two days that begin every day."""
    _, events = _click_stream(spark, sf_dir)
    return windows.into_table(windows.window_counts(events, "ts", "2 days", "1 day"), _folder(spark)).select(_time("start"), "edge_id", "offset", "mult")


SESSIONS = "ses AS (SELECT edge_id, ts::TIMESTAMP AS ts, sum(fresh) OVER (PARTITION BY edge_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT edge_id, ts, CASE WHEN ts::TIMESTAMP < lag(ts::TIMESTAMP) OVER (PARTITION BY edge_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM ev))"


@query(O.sql(*CLICKS, LAST, SESSIONS, select="""SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 6 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", edge_id::BIGINT AS edge_id, count(*) AS mult FROM ses, late GROUP BY edge_id, k, closed HAVING max(ts) + INTERVAL 6 HOUR <= closed"""))
def stream_session_counts(spark, sf_dir):
    """Sessions of an edge: events with less than six hours between them."""
    _, events = _click_stream(spark, sf_dir)
    return windows.into_table(windows.session_counts(events, "ts", "6 hours"), _folder(spark)).select(_time("start"), _time("end"), "edge_id", "mult")


@query(O.sql(*CLICKS, select="SELECT event_type, count(*) AS events, sum(edge_id)::BIGINT AS edges FROM ev GROUP BY ALL"))
def stream_without_repeats(spark, sf_dir):
    """The stream with every event sent three times, repeats dropped again within the watermark."""
    _, events = _click_stream(spark, sf_dir)
    sent = events.withColumn("again", F.explode(F.array(*map(F.lit, range(3))))).drop("again")
    once = windows.deduplicated(sent, "event_id", "ts", "1 day").select("event_type", "edge_id")
    return windows.into_table(once, _folder(spark)).groupBy("event_type").agg(F.count(F.lit(1)).alias("events"), F.sum("edge_id").alias("edges"))


@query(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(), O.clicks(f'''WHERE date_trunc('week', ts) = DATE '{w}' AND DATE '{w}' + INTERVAL 7 DAY <= (SELECT max(ts::TIMESTAMP) - INTERVAL 1 DAY FROM events) '''), O.local(T), O.scored(), HOT, select=f'''SELECT '{w} 00:00:00' AS start, count(*) AS positions, sum(mult)::BIGINT AS events, sum(n)::BIGINT AS n_sum FROM hot HAVING count(*) > 0''')})" for w in WEEKS))
def stream_window_hotspots(spark, sf_dir):
    """Hotspots of each calendar week, computed when it has closed."""
    net, events = _click_stream(spark, sf_dir)
    hot = windows.closed_hotspots(net, windows.window_counts(_days_on(events, 4), "ts", "7 days"), _folder(spark), T, ALPHA)
    hot = hot.withColumn("start", F.col("start") + F.expr("INTERVAL 4 DAYS"))
    return hot.groupBy(_time("start")).agg(F.count(F.lit(1)).alias("positions"), F.sum("mult").alias("events"), F.sum("n").alias("n_sum"))


# ---- SQL text: views, functions, table functions -----------------------------------------------------------------------------


@query(O.sql(*PLANTED_HOT, select='SELECT edge_id, offs AS "offset", n, len, round(z, 6) AS z FROM hot'))
def sql_hotspots(spark, sf_dir):
    sqlapi.register(spark, *planted(spark, sf_dir), T)
    return spark.sql(f"SELECT edge_id, offset, n, len, round(z, 6) AS z FROM net_local_stat WHERE z > normal_quantile({ALPHA}D)")


@query(O.sql(*PLANTED, O.local(T), O.scored(), select=f"SELECT count(*) AS positions, round(sum({O.cdf('z')}), 4) AS sum_cdf FROM st"))
def sql_functions(spark, sf_dir):
    sqlapi.register(spark, *planted(spark, sf_dir), T)
    return spark.sql("SELECT count(*) AS positions, round(sum(normal_cdf(z)), 4) AS sum_cdf FROM net_local_stat")


@query(O.sql(O.grid(), O.INC, O.reach(T_WIDE), select=ISO_SQL))
def sql_isodistance(spark, sf_dir):
    sqlapi.register_tables(spark, *planted(spark, sf_dir))
    return spark.sql(f"SELECT on_edge AS edge_id, sum(hi - lo) AS covered FROM isodistance(100, 10, {T_WIDE}) GROUP BY on_edge")


@query(O.sql(*SMALL, O.ladders(), O.climb(O.PROFILE_RUNGS), select='SELECT xe::BIGINT AS edge_id, count(*) AS radii, sum(t)::BIGINT AS t_sum, sum(n)::BIGINT AS n_sum, sum(len)::BIGINT AS len_sum FROM up GROUP BY ALL'))
def sql_radius_profile(spark, sf_dir):
    """The table function beside every place, added up by edge."""
    net, pos = small(spark, sf_dir)
    sqlapi.register_tables(spark, net, pos)
    pos.createOrReplaceTempView("ring_positions")
    return spark.sql("SELECT p.edge_id, count(*) AS radii, sum(r.radius) AS t_sum, sum(r.n) AS n_sum, sum(r.len) AS len_sum FROM ring_positions p, LATERAL radius_profile(p.edge_id, p.offset) r GROUP BY p.edge_id")


# ---- an irregular network: nearest neighbours among the embeddings; its lengths come from sums of floats, so it has no twin ------


@query()
def irregular_edges(spark, sf_dir):
    return layouts.neighbours(spark, sf_dir).edges


@query()
def irregular_hotspots(spark, sf_dir):
    """Hotspots of toxic documents, laid on the neighbours' network."""
    net = layouts.neighbours(spark, sf_dir)
    net = Network(cut(net.locations), cut(net.edges))
    return fixed.hotspots(net, overlay.positions(layouts.documents_on(spark, sf_dir, net).filter("toxic = 1")), 3000, ALPHA)


@query(REACH_SQL)
def location_reach_shuffled_ids(spark, sf_dir):
    """Cells on a network whose ids say nothing about the map; ids are set back in the result."""
    net = layouts.grid(spark, sf_dir)
    new = lambda c: F.xxhash64(F.lit("id"), c)
    odd = Network(net.locations.select(new(F.col("loc_id")).alias("loc_id")), net.edges.select("edge_id", new(F.col("p")).alias("p"), new(F.col("q")).alias("q"), "w"))
    back = cut(net.locations.select(F.col("loc_id").alias("old"), new(F.col("loc_id")).alias("new")))
    end = lambda c: back.select(F.col("new").alias(f"_{c}"), F.col("old").alias(f"old_{c}"))
    far = reach.bounded(Network(cut(odd.locations), cut(odd.edges)), T, strategy="cells")
    return far.join(end("src"), F.col("src") == F.col("_src")).join(end("loc"), F.col("loc") == F.col("_loc")).select(F.col("old_src").alias("src"), F.col("old_loc").alias("loc"), "d")


# ---- workloads -------------------------------------------------------------------------------------------------------


@query(by_method(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(share=s), O.lines_of_orders('(SELECT count(*) FROM loc)'), O.local(T), O.scored(), HOT, select=f'''SELECT {s}::INTEGER AS share, (SELECT count(*) FROM loc) AS locations, count(*) AS positions, sum(mult)::BIGINT AS hotspots FROM hot''')})" for s in SHARES)))
def location_sweep(spark, sf_dir):
    """Fixed radius on parts of the network of growing size, by three methods; all line items are laid on each part. At the default
    radius the twin has room for the planted layout only: location_sweep_wide."""
    return _location_sweep(spark, sf_dir, T, lambda net, k: layouts.lines_of_orders(spark, sf_dir, net, k))


def _location_sweep(spark, sf_dir, t, events):
    n = load(spark, sf_dir, "customer").count()
    frames = []
    for s in SHARES:
        k = n * s // 100
        net = layouts.grid(spark, sf_dir, k)
        pos = cut(overlay.positions(events(net, k)))
        hot = fixed.counted(net, pos, [(t, m) for m in METHODS], ALPHA)
        frames.append(hot.select(F.lit(s).alias("share"), F.lit(k).cast("long").alias("locations"), "positions", "hotspots", "method"))
    return _union(frames)


@query(by_method(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(share=s), O.planted_orders(), O.local(T_WIDE), O.scored(), HOT, select=f'''SELECT {s}::INTEGER AS share, (SELECT count(*) FROM loc) AS locations, count(*) AS positions, sum(mult)::BIGINT AS hotspots FROM hot''')})" for s in SHARES)))
def location_sweep_wide(spark, sf_dir):
    """The same at the default radius, with all planted events on each part."""
    return _location_sweep(spark, sf_dir, T_WIDE, lambda net, k: layouts.planted_orders(spark, sf_dir, net))


@query(by_method(" UNION ALL ".join(f"SELECT * FROM ({O.sql(O.grid(), O.planted_orders(percent=s), O.local(T_WIDE), O.scored(), HOT, select=f'''SELECT {s}::INTEGER AS share, (SELECT V FROM vn) AS events, count(*) AS positions, sum(mult)::BIGINT AS hotspots FROM hot''')})" for s in SHARES)))
def event_sweep(spark, sf_dir):
    """Fixed radius with growing samples of the planted events, the last of them all, by three methods."""
    net = layouts.grid(spark, sf_dir)
    events = cut(layouts.planted_orders(spark, sf_dir, net))
    frames = []
    for s in SHARES:
        some = cut(overlay.positions(layouts.sample(events, "event_id", s)))
        n = some.agg(F.sum("mult").alias("events"))
        hot = fixed.counted(net, some, [(T_WIDE, m) for m in METHODS], ALPHA)
        frames.append(hot.select(F.lit(s).alias("share"), "positions", "hotspots", "method").crossJoin(n))
    return _union(frames)


@query()
def free_event_sweep_baselines(spark, sf_dir):
    """Free radius with growing samples of the planted events, the last of them all: radius errors of the step search, of the same on
    the sharing baseline, and of the exhaustive scan."""
    net = written(layouts.grid(spark, sf_dir))
    return _accuracies(net, cut(layouts.planted_orders(spark, sf_dir, net)), True)


@query()
def free_location_sweep_baselines(spark, sf_dir):
    """The same on parts of the network of growing size, with all planted events on each."""
    n = load(spark, sf_dir, "customer").count()
    frames = []
    for s in SHARES:
        net = layouts.grid(spark, sf_dir, n * s // 100)
        frames.append(_accuracy(net, overlay.positions(layouts.planted_orders(spark, sf_dir, net)), True).withColumn("share", F.lit(s)))
    return _union(frames)


@query()
def free_event_sweep(spark, sf_dir):
    """Free radius with samples of the planted events: hotspots of the step search, radius error, share of equal radii."""
    net = written(layouts.grid(spark, sf_dir))
    events = cut(layouts.planted_orders(spark, sf_dir, net))
    return _union([_step_error(net, cut(overlay.positions(layouts.sample(events, "event_id", s)))).withColumn("share", F.lit(s)) for s in SHARES])


def _step_error(net, pos):
    exact, step = free.compared(net, pos, ALPHA)
    return measure.radius_error(step, exact)


@query()
def free_location_sweep(spark, sf_dir):
    """Free radius on parts of the network of growing size."""
    n = load(spark, sf_dir, "customer").count()
    frames = []
    for s in SHARES:
        net = written(layouts.grid(spark, sf_dir, n * s // 100))
        frames.append(_step_error(net, cut(overlay.positions(layouts.planted_orders(spark, sf_dir, net)))).withColumn("share", F.lit(s)))
    return _union(frames)


@query(" UNION ALL ".join(f"SELECT * FROM ({O.sql(*SMALL, O.ladders(), O.climb(O.STEP_RUNGS), select=f'SELECT {a}::DOUBLE AS alpha_min, count(*) AS hotspots, sum(radius)::BIGINT AS sum_radius FROM ({O.radius_rows(O.STEP_RUNGS, GATE, a)})')})" for a in ALPHAS))
def free_alpha_sweep(spark, sf_dir):
    """Free radius at growing minimum levels."""
    net, pos = small(spark, sf_dir)
    pos = cut(pos)
    return free.step_levels(net, pos, ALPHAS)


@query()
def free_centres_sweep(spark, sf_dir):
    """Free radius with more planted centres and wider rings."""
    net = written(layouts.grid(spark, sf_dir))
    frames = []
    for centres, rings in ((5, 1), (20, 1), (20, 2)):
        pos = cut(overlay.positions(layouts.planted_orders(spark, sf_dir, net, centres, rings)))
        frames.append(free.step_radius(net, pos, ALPHA).agg(F.lit(centres).alias("centres"), F.lit(rings).alias("rings"), F.count(F.lit(1)).alias("hotspots"), F.avg("radius").alias("mean_radius")))
    return _union(frames)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hotspots of the planted layout at the default radius and level."""
    return fixed.hotspots(*planted(spark, sf_dir), T_WIDE, ALPHA)

