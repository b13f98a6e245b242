"""DuckDB twins of the queries. They compute from definitions: distances of all pairs of places, coverage of every edge."""

from __future__ import annotations

from netspot.functions.stat import normal_cdf_sql, z_of


def h(col: str, k: int) -> str:
    return f"('0x' || substr(md5({col}::VARCHAR), {8 * k - 7}, 8))::BIGINT"


def _weight(a: str, b: str) -> str:
    return f"(floor(abs({a} - {b}))::BIGINT % 121 + 40)"


def grid(limit: int | None = None, share: int | None = None) -> list[str]:
    """CTEs loc(id), e(edge_id, p, q, w) of the customers' grid; share: percent of the keys."""
    where = f"WHERE c_custkey < {limit}" if limit else f"WHERE c_custkey < (SELECT count(*) FROM customer) * {share} // 100" if share else ""
    return [
        f"na AS (SELECT c_custkey::BIGINT AS id, c_acctbal AS v FROM customer {where})",
        "nn AS (SELECT count(*)::BIGINT AS n, ceil(sqrt(count(*)))::BIGINT AS s FROM na)",
        "loc AS (SELECT id FROM na)",
        f"e AS (SELECT row_number() OVER (ORDER BY p, q) - 1 AS edge_id, p, q, w FROM (SELECT a.id AS p, b.id AS q, {_weight('a.v', 'b.v')} AS w FROM na a JOIN na b ON b.id = a.id + 1, nn WHERE a.id % s < s - 1 UNION ALL SELECT a.id, b.id, {_weight('a.v', 'b.v')} FROM nn, na a JOIN na b ON b.id = a.id + (SELECT s FROM nn)))",
    ]


def ring() -> list[str]:
    return [
        "na AS (SELECT s_suppkey::BIGINT AS id, s_acctbal AS v FROM supplier)",
        "nn AS (SELECT count(*)::BIGINT AS n FROM na)",
        "loc AS (SELECT id FROM na)",
        "ends AS (SELECT DISTINCT least(id, o) AS p, greatest(id, o) AS q FROM (SELECT id, (id + 1) % n AS o FROM na, nn UNION ALL SELECT id, (id + 4) % n FROM na, nn WHERE id % 5 = 0) WHERE id <> o)",
        f"e AS (SELECT row_number() OVER (ORDER BY p, q) - 1 AS edge_id, p, q, {_weight('a.v', 'b.v')} AS w FROM ends JOIN na a ON a.id = p JOIN na b ON b.id = q)",
    ]


INC = "inc AS (SELECT loc, edge_id, w, other, side, row_number() OVER (PARTITION BY loc ORDER BY edge_id) - 1 AS place, count(*) OVER (PARTITION BY loc) AS degree FROM (SELECT p AS loc, edge_id, w, q AS other, 'p' AS side FROM e UNION ALL SELECT q, edge_id, w, p, 'q' FROM e))"
LINED = "lined AS (SELECT edge_id, w, (sum(w) OVER (ORDER BY edge_id) - w)::BIGINT AS lo FROM e)"
TOT = "tot AS (SELECT sum(w)::BIGINT AS L, count(*) AS m FROM e)"
POS = "pos AS (SELECT edge_id, offs, count(*)::BIGINT AS mult FROM ev GROUP BY edge_id, offs)"


def _along(where: str, keys: str = "orders", id_col: str = "o_orderkey") -> str:
    return f"SELECT o.id, l.edge_id, (g - lo) AS offs FROM (SELECT {id_col} AS id, {h(id_col, 1)} % (SELECT L FROM tot) AS g FROM {keys} {where}) o JOIN lined l ON g >= lo AND g < lo + w"


def uniform_orders() -> list[str]:
    return [INC, LINED, TOT, f"ev AS ({_along('')})", POS]


def planted_orders(centres: int = 20, percent: int = 100) -> list[str]:
    k = "o_orderkey"
    some = f"AND {h(k, 3)} % 100 < {percent}" if percent < 100 else ""
    hub = f"({h(k, 1)} % {centres}) * ((SELECT count(*) FROM loc) // {centres}) + (SELECT count(*) FROM loc) // {2 * centres}"
    near = f"SELECT o.id, i.edge_id, h2 % (i.w + 1) AS offs FROM (SELECT {k} AS id, {hub} AS l, {h(k, 2)} AS h2, {h(k, 3)} AS h3 FROM orders WHERE {k} % 10 = 0 {some}) o JOIN inc i ON i.loc = l AND i.place = h3 % i.degree"
    return [INC, LINED, TOT, f"ev AS ({_along(f'WHERE {k} % 10 <> 0 {some}')} UNION ALL {near})", POS]


def lines_of_orders(limit: str | None = None, where: str = "") -> list[str]:
    loc = f"o_custkey % {limit}" if limit else "o_custkey"
    return [INC, LINED, TOT, f"ev AS (SELECT i.edge_id, (31 * l_partkey + 17 * l_linenumber + l_orderkey) % (i.w + 1) AS offs, l_returnflag FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN inc i ON i.loc = {loc} AND i.place = l_suppkey % i.degree {where})", POS]


def clicks(where: str = "") -> list[str]:
    return [INC, LINED, TOT, f"ev AS (SELECT i.edge_id, {h('event_id', 1)} % (i.w + 1) AS offs, event_type, ts, event_id FROM events JOIN inc i ON i.loc = user_id * 10 AND i.place = event_id % i.degree {where})", POS]


def small_customers(percent: int = 100) -> list[str]:
    k = "c_custkey"
    some = f"AND {h(k, 3)} % 100 < {percent}" if percent < 100 else ""
    hot = f"SELECT o.id, e.edge_id, h2 % (e.w + 1) AS offs FROM (SELECT {k} AS id, ({h(k, 1)} % 4) * ((SELECT m FROM tot) // 4) AS f, {h(k, 2)} AS h2 FROM customer WHERE {k} % 5 = 0 {some}) o JOIN e ON e.edge_id = f"
    return [INC, LINED, TOT, f"ev AS ({_along(f'WHERE {k} % 5 <> 0 {some}', 'customer', k)} UNION ALL {hot})", POS]


def reach(bound: int | None = None) -> str:
    """rm(src, loc, d): shortest distances, all or up to a bound."""
    within = f"AND r.d + i.w <= {bound}" if bound is not None else ""
    return f"rm(src, loc, d) USING KEY (src, loc) AS (SELECT id, id, 0::BIGINT FROM loc UNION (SELECT r.src, i.other, min(r.d + i.w) FROM rm r JOIN inc i ON i.loc = r.loc LEFT JOIN recurring.rm k ON k.src = r.src AND k.loc = i.other WHERE (k.d IS NULL OR r.d + i.w < k.d) {within} GROUP BY r.src, i.other))"


def local(t: int) -> list[str]:
    """loc_stat(edge_id, offs, mult, n, len): events and length within t, from event to location distances."""
    return [
        reach(t),
        f"xd AS (SELECT x.edge_id, x.offs, rm.loc, min(go + d) AS d FROM (SELECT pos.edge_id, offs, p AS s, offs AS go FROM pos JOIN e USING (edge_id) UNION ALL SELECT pos.edge_id, offs, q, w - offs FROM pos JOIN e USING (edge_id)) x JOIN rm ON rm.src = s WHERE go + d <= {t} GROUP BY ALL)",
        f"met AS (SELECT DISTINCT edge_id, offs, f, y, m FROM (SELECT xd.edge_id, xd.offs, y.edge_id AS f, y.offs AS y, y.mult AS m FROM xd JOIN inc i ON i.loc = xd.loc JOIN pos y ON y.edge_id = i.edge_id WHERE xd.d + CASE WHEN i.side = 'p' THEN y.offs ELSE i.w - y.offs END <= {t} UNION ALL SELECT a.edge_id, a.offs, b.edge_id, b.offs, b.mult FROM pos a JOIN pos b ON a.edge_id = b.edge_id WHERE abs(a.offs - b.offs) <= {t}))",
        "cnt AS (SELECT edge_id, offs, sum(m)::BIGINT AS n FROM met GROUP BY ALL)",
        f"cov AS (SELECT edge_id, offs, sum(part)::BIGINT AS len FROM (SELECT xd.edge_id, xd.offs, i.edge_id AS f, least(any_value(i.w), sum({t} - xd.d)) AS part FROM xd JOIN inc i ON i.loc = xd.loc WHERE i.edge_id <> xd.edge_id GROUP BY ALL) GROUP BY ALL)",
        f"own AS (SELECT x.edge_id, x.offs, x.mult, least(x.offs, {t} + coalesce({t} - a.d, 0)) + least(w - x.offs, {t} + coalesce({t} - b.d, 0)) AS len FROM pos x JOIN e USING (edge_id) LEFT JOIN xd a ON a.edge_id = x.edge_id AND a.offs = x.offs AND a.loc = p LEFT JOIN xd b ON b.edge_id = x.edge_id AND b.offs = x.offs AND b.loc = q)",
        "loc_stat AS (SELECT own.edge_id, own.offs, own.mult, cnt.n, (own.len + coalesce(cov.len, 0))::BIGINT AS len FROM own JOIN cnt USING (edge_id, offs) LEFT JOIN cov USING (edge_id, offs))",
    ]


VN = "vn AS (SELECT sum(mult)::BIGINT AS V FROM pos)"


def z_sql(n: str = "n", length: str = "len") -> str:
    return f"CASE WHEN V <= 1 THEN NULL WHEN {length} = 0 THEN 'infinity'::DOUBLE WHEN {length} >= L THEN NULL ELSE (({n} * L)::DOUBLE / (V - 1) - {length}) / sqrt((L * {length})::DOUBLE * (1 - {length}::DOUBLE / L) / (V - 1)) END"


def scored(source: str = "loc_stat") -> list[str]:
    return [VN, f"st AS (SELECT *, {z_sql()} AS z FROM {source}, tot, vn)"]


def sql(*parts: list[str] | str, select: str) -> str:
    ctes = [c for p in parts for c in ([p] if isinstance(p, str) else p)]
    return f"WITH RECURSIVE {', '.join(ctes)} {select}"


def ladders() -> list[str]:
    """For small networks: dist(xe, xo, d, m) to every event, and ends(xe, xo, f, dp, dq, wf) to both ends of every edge;
    the own edge is cut at the place into two."""
    return [
        reach(),
        "xd AS (SELECT x.edge_id AS xe, x.offs AS xo, rm.loc, min(go + d) AS d FROM (SELECT pos.edge_id, offs, p AS s, offs AS go FROM pos JOIN e USING (edge_id) UNION ALL SELECT pos.edge_id, offs, q, w - offs FROM pos JOIN e USING (edge_id)) x JOIN rm ON rm.src = s GROUP BY ALL)",
        "ends_of AS (SELECT a.xe, a.xo, e.edge_id AS f, a.d AS dp, b.d AS dq, e.w AS wf FROM xd a JOIN e ON e.p = a.loc JOIN xd b ON b.xe = a.xe AND b.xo = a.xo AND b.loc = e.q)",
        "pieces AS (SELECT xe, xo, dp, dq, wf FROM ends_of WHERE f <> xe UNION ALL SELECT xe, xo, 0, dp, xo FROM ends_of WHERE f = xe UNION ALL SELECT xe, xo, 0, dq, wf - xo FROM ends_of WHERE f = xe)",
        "dist AS (SELECT a.xe, a.xo, y.edge_id AS ye, y.offs AS yo, y.mult AS m, CASE WHEN y.edge_id = a.xe THEN least(abs(a.xo - y.offs), dp + y.offs, dq + wf - y.offs) ELSE least(dp + y.offs, dq + wf - y.offs) END AS d FROM ends_of a JOIN pos y ON y.edge_id = a.f)",
    ]


def climb(rungs: str, x: str = "") -> list[str]:
    """rungs: SELECT DISTINCT xe, xo, t. up(xe, xo, t, n, len, z, i, last, k): every rung with its score and, as k, where the rise first
    ends. ``x`` marks the names of a second climb in one statement."""
    return [
        f"rung{x} AS ({rungs})",
        f"cd{x} AS (SELECT xe, xo, d, sum(sum(m)) OVER (PARTITION BY xe, xo ORDER BY d) AS n FROM dist GROUP BY xe, xo, d)",
        f"rn{x} AS (SELECT r.xe, r.xo, r.t, c.n::BIGINT AS n FROM rung{x} r ASOF JOIN cd{x} c ON c.xe = r.xe AND c.xo = r.xo AND r.t >= c.d)",
        f"rl{x} AS (SELECT r.xe, r.xo, r.t, sum(least(wf, greatest(r.t - dp, 0) + greatest(r.t - dq, 0)))::BIGINT AS len FROM rung{x} r JOIN pieces p ON p.xe = r.xe AND p.xo = r.xo GROUP BY ALL)",
        *([] if x else [VN]),
        f"rz{x} AS (SELECT r.*, len, {z_sql()} AS z, row_number() OVER (PARTITION BY r.xe, r.xo ORDER BY r.t) - 1 AS i, count(*) OVER (PARTITION BY r.xe, r.xo) AS last FROM rn{x} r JOIN rl{x} USING (xe, xo, t), tot, vn)",
        f"rf{x} AS (SELECT *, NOT coalesce(lead(z) OVER (PARTITION BY xe, xo ORDER BY t) > z, false) AS falls FROM rz{x})",
        f"up{x} AS (SELECT *, min(CASE WHEN falls THEN i END) OVER (PARTITION BY xe, xo) AS k, first_value(z) OVER (PARTITION BY xe, xo ORDER BY t) AS z0 FROM rf{x})",
    ]


EXACT_RUNGS = "SELECT DISTINCT pos.edge_id AS xe, pos.offs AS xo, w AS t FROM pos JOIN e USING (edge_id) UNION SELECT DISTINCT d.xe, d.xo, d.d FROM dist d JOIN e ON e.edge_id = d.xe WHERE d.d > e.w"
STEP_RUNGS = "SELECT DISTINCT pos.edge_id AS xe, pos.offs AS xo, w + rm.d AS t FROM pos JOIN e USING (edge_id) JOIN rm ON rm.src = e.p"
PROFILE_RUNGS = "SELECT DISTINCT xe, xo, d AS t FROM dist WHERE d > 0"
LLR = "CASE WHEN n > V * len::DOUBLE / L AND len > 0 THEN n * ln(n / (V * len::DOUBLE / L)) + CASE WHEN V > n THEN (V - n) * ln((V - n) / (V - V * len::DOUBLE / L)) ELSE 0.0 END ELSE 0.0 END"


def radius_rows(rungs: str, gate: str, alpha: float, x: str = "") -> str:
    """found(edge_id, offset, radius, n, len, z): the rung before the first fall."""
    first = f"AND z0 > {z_of(alpha)!r}" if gate == "initial" else ""
    return f"SELECT xe AS edge_id, xo AS offs, t AS radius, n, len, z, i + CASE WHEN i + 1 < last THEN 2 ELSE 1 END AS steps FROM up{x} WHERE i = k AND z > {z_of(alpha)!r} {first}"


def cdf(z: str) -> str:
    return normal_cdf_sql(z)
