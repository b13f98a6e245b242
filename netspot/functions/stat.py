"""Statistics of one place: expected value, spread, significance. Everything is a column expression."""

from __future__ import annotations

import math
from statistics import NormalDist

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netspot.model import Network

NORMAL = NormalDist()
#: Coefficients of the rational approximation of the error function (error below 1.5e-7).
ERF = (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)
ERF_P = 0.3275911


def z_of(alpha: float) -> float:
    """Quantile of the normal law."""
    return NORMAL.inv_cdf(alpha)


def normal_cdf(z: Column) -> Column:
    x = F.abs(z) / math.sqrt(2)
    t = 1 / (1 + ERF_P * x)
    poly = F.lit(0.0)
    for a in reversed(ERF):
        poly = (poly + a) * t
    erf = 1 - poly * F.exp(-x * x)
    return F.when(z >= 0, (1 + erf) / 2).otherwise((1 - erf) / 2)


#: The published rational approximation of the normal quantile (relative error below 1.2e-9), numerators and denominators.
QUANTILE_MID = (-39.69683028665376, 220.9460984245205, -275.9285104469687, 138.3577518672690, -30.66479806614716, 2.506628277459239)
QUANTILE_MID_BELOW = (-54.47609879822406, 161.5858368580409, -155.6989798598866, 66.80131188771972, -13.28068155288572, 1.0)
QUANTILE_TAIL = (-0.007784894002430293, -0.3223964580411365, -2.400758277161838, -2.549732539343734, 4.374664141464968, 2.938163982698783)
QUANTILE_TAIL_BELOW = (0.007784695709041462, 0.3224671290700398, 2.445134137142996, 3.754408661907416, 1.0)
QUANTILE_TURN = 0.02425


def normal_quantile_sql(p: str) -> str:
    """Quantile of the normal law as SQL text; infinite at 0 and 1."""

    def poly(x: str, coefficients: tuple[float, ...]) -> str:
        out = repr(coefficients[0]) + "D"
        for c in coefficients[1:]:
            out = f"({out}*{x}+({c!r}D))"
        return out

    mid, low, high = f"({p}-0.5D)", f"sqrt(-2D*ln({p}))", f"sqrt(-2D*ln(1D-{p}))"
    tail = lambda x: f"{poly(x, QUANTILE_TAIL)}/{poly(x, QUANTILE_TAIL_BELOW)}"
    middle = f"{poly(f'({mid}*{mid})', QUANTILE_MID)}*{mid}/{poly(f'({mid}*{mid})', QUANTILE_MID_BELOW)}"
    return f"(CASE WHEN {p} <= 0D THEN CAST('-Infinity' AS DOUBLE) WHEN {p} >= 1D THEN CAST('Infinity' AS DOUBLE) WHEN {p} < {QUANTILE_TURN}D THEN {tail(low)} WHEN {p} > 1D-{QUANTILE_TURN}D THEN -({tail(high)}) ELSE {middle} END)"


def normal_cdf_sql(z: str) -> str:
    """The same formula as SQL text."""
    x = f"(abs({z})/sqrt(2.0::DOUBLE))"
    t = f"(1/(1+{ERF_P}::DOUBLE*{x}))"
    poly = "0.0::DOUBLE"
    for a in reversed(ERF):
        poly = f"(({poly}+({a})::DOUBLE)*{t})"
    return f"(CASE WHEN {z} >= 0 THEN (1+(1-{poly}*exp(-{x}*{x})))/2 ELSE (1-(1-{poly}*exp(-{x}*{x})))/2 END)"


def network_totals(net: Network, positions: DataFrame) -> DataFrame:
    """One row: n_locations, n_edges, total_len, n_events, n_positions, n_event_edges, n_segments, rho."""
    e = net.edges.agg(F.count(F.lit(1)).alias("n_edges"), F.coalesce(F.sum("w"), F.lit(0)).alias("total_len"))
    v = positions.agg(F.coalesce(F.sum("mult"), F.lit(0)).alias("n_events"), F.count(F.lit(1)).alias("n_positions"), F.countDistinct("edge_id").alias("n_event_edges"))
    out = net.locations.agg(F.count(F.lit(1)).alias("n_locations")).crossJoin(F.broadcast(e)).crossJoin(F.broadcast(v))
    rho = F.when(F.col("total_len") > 0, (F.col("n_events") - 1) / F.col("total_len"))
    return out.withColumn("n_segments", F.col("n_positions") + F.col("n_event_edges")).withColumn("rho", rho)


def edge_counts(net: Network, positions: DataFrame) -> DataFrame:
    """Number of events on every edge, 0 included."""
    n = positions.groupBy(F.col("edge_id").alias("_e")).agg(F.sum("mult").alias("_n"))
    return net.edges.join(n, F.col("edge_id") == F.col("_e"), "left").select("edge_id", F.coalesce("_n", F.lit(0)).alias("n"))


def k_value(n: Column, total_len: Column, n_events: Column) -> Column:
    """Events within reach over the mean number per unit of length; null with a single event."""
    return F.when(n_events > 1, n * total_len / (n_events - 1))


def variance(length: Column, total_len: Column, n_events: Column) -> Column:
    return F.when(n_events > 1, total_len * length * (1 - length / total_len) / (n_events - 1))


def z_score(n: Column, length: Column, total_len: Column, n_events: Column) -> Column:
    """Infinite where there is no length (certain), null where the whole network is in reach or there is one event."""
    var = variance(length, total_len, n_events)
    return F.when(n_events <= 1, F.lit(None).cast("double")).when(length == 0, F.lit(float("inf"))).when(length >= total_len, F.lit(None).cast("double")).otherwise((k_value(n, total_len, n_events) - length) / F.sqrt(var))


def finalise(local: DataFrame, totals: DataFrame) -> DataFrame:
    """Adds k, var, z and sig to (edge_id, offset, mult, n, len); totals is one row."""
    one = totals.select(F.col("total_len").alias("_L"), F.col("n_events").alias("_V"))
    out = local.crossJoin(F.broadcast(one))
    L, V = F.col("_L"), F.col("_V")
    out = out.withColumn("k", k_value(F.col("n"), L, V)).withColumn("var", variance(F.col("len"), L, V)).withColumn("z", z_score(F.col("n"), F.col("len"), L, V))
    return out.withColumn("sig", F.when(F.col("len") == 0, F.when(F.col("z").isNotNull(), 1.0)).otherwise(normal_cdf(F.col("z")))).drop("_L", "_V")


def k_quantile(length: Column, alpha: float, total_len: Column, n_events: Column) -> Column:
    """Value of the statistic that randomness exceeds with probability 1 - alpha."""
    return length + z_of(alpha) * F.sqrt(variance(length, total_len, n_events))


def is_hotspot(z: Column, alpha: float) -> Column:
    return F.coalesce(z > z_of(alpha), F.lit(False))


def hotspots(finalised: DataFrame, alpha: float) -> DataFrame:
    return finalised.filter(is_hotspot(F.col("z"), alpha))


def log_likelihood(n: Column, m: Column, total: Column) -> Column:
    """Log likelihood ratio of n events where m are expected, of ``total``; 0 where there are no more than expected."""
    rest = F.when(total > n, (total - n) * F.log((total - n) / (total - m))).otherwise(0.0)
    return F.when((n > m) & (m > 0), n * F.log(n / m) + rest).otherwise(0.0)


def _log_factorial_rest(n: np.ndarray) -> np.ndarray:
    """ln n! less Stirling's ln(sqrt(2 pi n) (n/e)^n); small n by the definition."""
    small = np.array([0.0, *(math.lgamma(k + 1) - (k + 0.5) * math.log(k) + k - 0.5 * math.log(2 * math.pi) for k in range(1, 16))])
    with np.errstate(divide="ignore", invalid="ignore"):
        series = 1 / (12 * n) - 1 / (360 * n**3) + 1 / (1260 * n**5) - 1 / (1680 * n**7)
    return np.where(n < 16, small[np.minimum(n, 15).astype(int)], series)


def _excess(x: np.ndarray, m: np.ndarray) -> np.ndarray:
    """x ln(x/m) + m - x, without loss where x is near m."""
    v = (x - m) / (x + m)
    v2 = v * v
    near = (x - m) * v + 2 * x * v * v2 * sum(v2**k / (2 * k + 3) for k in range(12))
    return np.where(np.abs(v) < 0.1, near, x * np.log(np.maximum(x, 1e-300) / m) + m - x)


def binomial_pmf(k: np.ndarray, m: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Probability of k of m, 0 < k < m, by the saddle point; exact to rounding also for billions."""
    logs = _log_factorial_rest(m) - _log_factorial_rest(k) - _log_factorial_rest(m - k) - _excess(k, m * p) - _excess(m - k, m * (1 - p))
    return np.sqrt(m / (2 * math.pi * k * (m - k))) * np.exp(logs)


def _fraction(a: np.ndarray, b: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Continued fraction of the incomplete beta function, for all rows at once until the last one settles."""
    tiny = 1e-300
    c, d = np.ones_like(x), 1 - (a + b) * x / (a + 1)
    d = 1 / np.where(np.abs(d) < tiny, tiny, d)
    h, open_ = d.copy(), np.ones(len(x), bool)
    m = 0
    while open_.any():
        m += 1
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            c = 1 + num / c
            d, c = 1 / np.where(np.abs(d) < tiny, tiny, d), np.where(np.abs(c) < tiny, tiny, c)
            step = c * d
            h = np.where(open_, h * step, h)
        open_ &= np.abs(step - 1) > 1e-14
        if m > 1_000_000:
            raise ArithmeticError("the incomplete beta function does not settle")
    return h


def binomial_cdf(k: np.ndarray, m: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Probability of at most k of m events, each with probability p."""
    k, m, p = (np.asarray(v, float) for v in (k, m, p))
    out = np.where((p <= 0) | (k >= m), 1.0, np.where((k < 0) | (p >= 1), 0.0, np.nan))
    none = np.isnan(out) & (k == 0)
    with np.errstate(divide="ignore", invalid="ignore"):
        out = np.where(none, np.exp(m * np.log1p(-p)), out)
    i = np.flatnonzero(np.isnan(out))
    if len(i):
        k, m, p = k[i], m[i], p[i]
        front = binomial_pmf(k, m, p) * (m - k) * p  # x^a (1-x)^b / B(a, b) with a = m - k, b = k + 1, x = 1 - p
        a, b, x = m - k, k + 1, 1 - p
        left = x < (a + 1) / (a + b + 2)
        f = _fraction(np.where(left, a, b), np.where(left, b, a), np.where(left, x, 1 - x))
        out[i] = np.clip(np.where(left, front * f / a, 1 - front * f / b), 0.0, 1.0)
    return out


def binomial_significance(finalised: DataFrame, totals: DataFrame) -> DataFrame:
    """Adds ``sig_binomial``: probability that of the other events fewer than n - 1 fall within the length, by the exact law."""
    one = totals.select(F.col("total_len").alias("_L"), F.col("n_events").alias("_V"))

    @F.pandas_udf("double")
    def below(n: pd.Series, length: pd.Series, total: pd.Series, events: pd.Series) -> pd.Series:
        return pd.Series(binomial_cdf(n.to_numpy() - 2, events.to_numpy() - 1, length.to_numpy() / total.to_numpy()))

    return finalised.crossJoin(F.broadcast(one)).withColumn("sig_binomial", below("n", "len", "_L", "_V")).drop("_L", "_V")


def global_statistic(local: DataFrame) -> DataFrame:
    """Whole-network form: the events' numbers added up, and the mean."""
    total = F.sum(F.col("n") * F.col("mult"))
    return local.agg(total.alias("n_sum"), F.sum("mult").alias("n_events"), (total / F.sum("mult")).alias("n_mean"))
