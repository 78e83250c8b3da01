"""Trend tests on trails, as column expressions over arrays of distances."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..settings import z_critical
from .columns import let


#: The tests of a trail ``d`` as SQL text, for plans (one expression to parse instead of many calls) and SQL functions.
S_SQL = "aggregate(transform(d, (x, i) -> aggregate(slice(d, i + 2, size(d)), 0L, (a, y) -> a + CASE WHEN y > x THEN 1L WHEN y < x THEN -1L ELSE 0L END)), 0L, (a, r) -> a + r)"
TIES_SQL = "CASE WHEN size(array_distinct(d)) = size(d) THEN 0L ELSE aggregate(transform(array_distinct(d), v -> CAST(size(filter(d, x -> x = v)) AS BIGINT)), 0L, (a, t) -> a + t * (t - 1) * (2 * t + 5)) END"
STRICT_SQL = "size(d) >= 2 AND forall(zip_with(slice(d, 1, size(d) - 1), slice(d, 2, size(d)), (x, y) -> y < x), b -> b)"
SPREAD_SQL = {"as_ties": "(n + g) * (n + g - 1) * (2 * (n + g) + 5) - g * (g - 1) * (2 * g + 5)", "drop": "n * (n - 1) * (2L * n + 5)"}
Z_SQL = "CASE WHEN s = 0 OR var <= 0 THEN 0D WHEN s > 0 THEN (s - 1) / sqrt(var) ELSE (s + 1) / sqrt(var) END"


def later(a: Column, i: Column) -> Column:
    """Entries behind place i (from 0)."""
    return F.slice(a, i + 2, F.size(a))


def is_strict(d: Column) -> Column:
    """Two values at least, each below the one before."""
    falls = F.zip_with(F.slice(d, 1, F.size(d) - 1), F.slice(d, 2, F.size(d)), lambda x, y: y < x)
    return F.when(F.size(d) < 2, F.lit(False)).otherwise(F.forall(falls, lambda x: x))


def is_strictly_diverging(d: Column) -> Column:
    """Two values at least, each above the one before."""
    return is_strict(F.transform(d, lambda x: -x))


def mk_s(d: Column) -> Column:
    """Mann-Kendall statistic: rises minus falls over all pairs."""
    rows = F.transform(d, lambda x, i: F.aggregate(later(d, i), F.lit(0).cast("bigint"), lambda s, y: s + F.when(y > x, 1).when(y < x, -1).otherwise(0).cast("bigint")))
    return F.aggregate(rows, F.lit(0).cast("bigint"), lambda s, r: s + r)


def spread(t: Column) -> Column:
    """t(t-1)(2t+5)."""
    return t * (t - 1) * (2 * t + 5)


def tie_term(d: Column) -> Column:
    """Sum of :func:`spread` over groups of equal values."""
    sizes = F.transform(F.array_distinct(d), lambda v: F.size(F.filter(d, lambda x: x == v)).cast("bigint"))
    some = F.aggregate(sizes, F.lit(0).cast("bigint"), lambda s, t: s + spread(t))
    return F.when(F.size(F.array_distinct(d)) == F.size(d), F.lit(0).cast("bigint")).otherwise(some)


def mk_var(n: Column, g: Column, ties: Column, gap_variance: str = "as_ties") -> Column:
    """Variance of S; gap points count as one more tied group, or not at all."""
    n, g = n.cast("bigint"), g.cast("bigint")
    if gap_variance == "drop":
        return (spread(n) - ties) / 18.0
    return (spread(n + g) - spread(g) - ties) / 18.0


def mk_z(s: Column, var: Column) -> Column:
    """Normal score of S with continuity correction; 0 where S or its variance is 0."""
    return F.when((s == 0) | (var <= 0), 0.0).when(s > 0, (s - 1) / F.sqrt(var)).otherwise((s + 1) / F.sqrt(var))


def verdict(z: Column, alpha: float, sided: str = "two") -> Column:
    """down, up or none at a significance level."""
    c = z_critical(alpha, sided)
    return F.when(z <= -c, "down").when(z >= c, "up").otherwise("none")


def p_value(z: Column) -> Column:
    """Two-sided p by a rational approximation of the error function (absolute error below 2e-7)."""
    x = F.abs(z) / math.sqrt(2)
    t = 1 / (1 + 0.3275911 * x)
    poly = ((((1.061405429 * t - 1.453152027) * t + 1.421413741) * t - 0.284496736) * t + 0.254829592) * t
    return poly * F.exp(-x * x)


def tau(s: Column, n: Column) -> Column:
    """Kendall's tau."""
    return F.when(n > 1, s / (n * (n - 1) / 2))


def tau_b(s: Column, n: Column, ties: Column) -> Column:
    """Kendall's tau with the pairs of equal values taken out; ``ties`` is their number."""
    pairs = n * (n - 1) / 2
    return F.when(pairs > ties, s / F.sqrt((pairs - ties) * pairs))


def tied_pairs(d: Column) -> Column:
    """Pairs of equal values."""
    sizes = F.transform(F.array_distinct(d), lambda v: F.size(F.filter(d, lambda x: x == v)).cast("bigint"))
    return F.aggregate(sizes, F.lit(0).cast("bigint"), lambda s, t: s + F.call_function("div", t * (t - 1), F.lit(2).cast("bigint")))


def median_of(a: Column) -> Column:
    """Median of an array; null without entries."""
    order = F.array_sort(a)
    n = F.size(order)
    mid = lambda k: F.get(order, k.cast("int"))
    return F.when(n > 0, (mid(F.floor((n - 1) / 2)) + mid(F.floor(n / 2))) / 2)


def intercept(d: Column, t: Column, slope: Column) -> Column:
    """Median value less the slope at the median time."""
    whole = lambda a: F.transform(a, lambda x: x.cast("double"))
    return median_of(whole(d)) - slope * median_of(whole(t))


def theil_sen(d: Column, t: Column) -> Column:
    """Median of the slopes between all pairs of points."""
    points = F.arrays_zip(d.alias("d"), t.alias("t"))
    points = F.zip_with(d, t, lambda x, y: F.struct(x.cast("double").alias("d"), y.cast("double").alias("t")))
    slopes = F.array_sort(F.flatten(F.transform(points, lambda p, i: F.transform(later(points, i), lambda q: (q["d"] - p["d"]) / (q["t"] - p["t"])))))
    n = F.size(slopes)
    mid = lambda k: F.get(slopes, k.cast("int"))
    return F.when(n > 0, (mid(F.floor((n - 1) / 2)) + mid(F.floor(n / 2))) / 2)


def gap_points(t: Column, lens: Column, m: int, rounding: str = "floor") -> Column:
    """Gap points behind each trail entry but the last."""
    how = getattr(F, rounding)
    pairs = F.zip_with(F.slice(t, 1, F.size(t) - 1), F.slice(t, 2, F.size(t)), lambda a, b: b - a)
    return F.zip_with(pairs, F.slice(lens, 1, F.size(t) - 1), lambda d, n: F.greatest(F.lit(0), how((d - n) / m)).cast("bigint"))


def gridded(d: Column, gaps: Column) -> Column:
    """Trail on a regular grid, null at gap points."""
    none = lambda n: F.transform(F.array_repeat(F.lit(0), n.cast("int")), lambda _: F.lit(None).cast("double"))
    parts = F.transform(d, lambda x, i: F.concat(F.array(x.cast("double")), none(F.coalesce(F.get(gaps, i), F.lit(0)))))
    return F.flatten(parts)


def max_abs_z(n: int, g: int, gap_variance: str = "as_ties") -> float:
    """Largest possible |Z| of a trail with n values and g gap points."""
    f = lambda t: t * (t - 1) * (2 * t + 5)
    var = f(n) / 18 if gap_variance == "drop" else (f(n + g) - f(g)) / 18
    return max(0.0, (n * (n - 1) / 2 - 1) / math.sqrt(var)) if var > 0 else 0.0


def _sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, v: s + v)


def prewhitened(d: Column) -> Column:
    """Trail without its lag-1 autocorrelation: x[i] - r x[i-1]."""

    def correlation(dev: Column) -> Column:
        head, tail = F.slice(dev, 1, F.size(dev) - 1), F.slice(dev, 2, F.size(dev))
        den = _sum(F.transform(dev, lambda v: v * v))
        return F.when(den > 0, _sum(F.zip_with(head, tail, lambda a, b: a * b)) / den).otherwise(0.0)

    def white(x: Column) -> Column:
        r = let(_sum(x) / F.size(x), lambda mean: let(F.transform(x, lambda v: v - mean), correlation))
        return let(r, lambda r: F.zip_with(F.slice(x, 2, F.size(x)), F.slice(x, 1, F.size(x) - 1), lambda b, a: b - r * a))

    return let(F.transform(d, lambda v: v.cast("double")), white)


def detrended(d: Column) -> Column:
    """(rest, slope): the trail without its median slope per entry, and that slope."""
    places = F.transform(d, lambda x, i: i.cast("double"))
    slope = F.coalesce(theil_sen(d, places), F.lit(0.0))
    return let(slope, lambda s: F.struct(F.transform(d, lambda x, i: x.cast("double") - s * i).alias("rest"), s.alias("slope")))


def ranks(d: Column) -> Column:
    """Ranks from 1, the mean rank for equal values."""
    return F.transform(d, lambda x: F.size(F.filter(d, lambda y: y < x)) + (F.size(F.filter(d, lambda y: y == x)) + 1) / 2)


def variance_factor(d: Column, alpha: float = 0.05) -> Column:
    """What the variance of S grows by where the ranks of the detrended trail are serially correlated.

    Lags count whose correlation is significant. Below three entries, and where the sum would not
    leave a positive variance, the factor is 1.
    """

    def lags(dev: Column, total: Column) -> Column:
        n = F.size(dev)

        def lag(k: Column) -> Column:
            rho = _sum(F.zip_with(F.slice(dev, 1, n - k), F.slice(dev, k + 1, n - k), lambda a, b: a * b)) / total
            return F.when(F.abs(rho) > z_critical(alpha) / F.sqrt(n), (n - k) * (n - k - 1) * (n - k - 2) * rho).otherwise(0.0)

        factor = 1 + 2 * _sum(F.transform(F.sequence(F.lit(1), n - 1), lambda k: let(k, lag))) / (n * (n - 1.0) * (n - 2))
        return F.when((n >= 3) & (total > 0), let(factor, lambda f: F.when(f > 0, f).otherwise(1.0))).otherwise(1.0)

    centred = lambda r: F.transform(r, lambda v: v - (F.size(r) + 1) / 2)
    squares = lambda dev: _sum(F.transform(dev, lambda v: v * v))
    return let(detrended(d)["rest"], lambda rest: let(ranks(rest), lambda r: let(centred(r), lambda dev: let(squares(dev), lambda total: lags(dev, total)))))


def trend_free_prewhitened(d: Column) -> Column:
    """Detrend, remove the lag-1 correlation of the rest, put the trend back; one entry shorter."""
    return let(detrended(d), lambda t: F.transform(prewhitened(t["rest"]), lambda x, i: x + t["slope"] * (i + 1)))
