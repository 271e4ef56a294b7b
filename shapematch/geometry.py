"""Vectors, lines and fits as Column expressions over arrays of doubles.

A query ``u`` matches a window ``v`` when ``a * u + b`` comes within ``eps`` of
it for some real ``a`` and ``b``: least squares of v on u.  All errors are sums
of residuals, never differences of large squares.  A constant query has no
direction: its scale is 0 and its offset the mean of the window.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TINY = 1e-20


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def total(x) -> Column:
    return F.aggregate(_c(x), F.lit(0.0), lambda s, e: s + e)


def spread(value, like) -> Column:
    """The value, once for each element; it is computed once per row, not per element."""
    return F.array_repeat(value, F.size(_c(like)))


def _with(x, value, f) -> Column:
    return F.zip_with(_c(x), spread(value, x), f)


def dot(x, y) -> Column:
    return total(F.zip_with(_c(x), _c(y), lambda a, b: a * b))


def norm(x) -> Column:
    return F.sqrt(dot(x, x))


def mean(x) -> Column:
    return total(x) / F.size(_c(x))


def angle(x, y) -> Column:
    """In radians; null if a vector is zero."""
    c = F.try_divide(dot(x, y), norm(x) * norm(y))
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), c)))


def lp_distance(x, y, p: float = 2) -> Column:
    gap = F.zip_with(_c(x), _c(y), lambda a, b: F.abs(a - b))
    if p == float("inf"):
        return F.array_max(gap)
    if p == 1:
        return total(gap)
    if p == 2:
        return F.sqrt(total(F.transform(gap, lambda g: g * g)))
    return F.pow(total(F.transform(gap, lambda g: F.pow(g, F.lit(float(p))))), F.lit(1.0 / p))


def ones(n: int) -> Column:
    return F.array_repeat(F.lit(1.0), n)


def scale(x, a) -> Column:
    return _with(x, a, lambda e, k: e * k)


def shift(x, b) -> Column:
    return _with(x, b, lambda e, k: e + k)


def scale_shift(x, a, b) -> Column:
    return shift(scale(x, a), b)


def center(x) -> Column:
    """Removes the mean: the part of x that no shift can change."""
    return _with(x, mean(x), lambda e, m: e - m)


def plus(x, y) -> Column:
    return F.zip_with(_c(x), _c(y), lambda a, b: a + b)


def minus(x, y) -> Column:
    return F.zip_with(_c(x), _c(y), lambda a, b: a - b)


def _share(u, v) -> Column:
    """How often v goes into u along v; 0 if v is (nearly) zero."""
    vv = dot(v, v)
    return F.when(vv <= 0, F.lit(0.0)).otherwise(F.try_divide(dot(u, v), vv))


def proj_along(u, v) -> Column:
    return scale(v, _share(u, v))


def proj_perp(u, v) -> Column:
    return minus(u, proj_along(u, v))


def line_at(p, d, t) -> Column:
    return plus(p, scale(d, t))


def on_plane(x, p0, normal, tol: float = 1e-9) -> Column:
    return F.abs(dot(minus(x, p0), normal)) <= tol * F.greatest(F.lit(1.0), norm(normal) * norm(x))


def point_gap(q, p, d) -> Column:
    """From point q to the line p + t d; to p if d is zero."""
    return norm(proj_perp(minus(q, p), d))


def line_gap(p1, d1, p2, d2, tol: float = 1e-18) -> Column:
    """Between two lines; parallel ones fall back to point and line."""
    across = proj_perp(d2, d1)
    apart = proj_perp(minus(p2, p1), d1)
    parallel = dot(across, across) <= tol * F.greatest(dot(d2, d2), F.lit(1e-300))
    return F.when(parallel, F.when(dot(d1, d1) > 0, norm(apart)).otherwise(point_gap(p1, p2, d2))).otherwise(norm(proj_perp(apart, across)))


def min_error_lines(u, v, n: int) -> Column:
    """Gap of the scale line of u (through 0) and the shift line of v (along all ones)."""
    zero = F.array_repeat(F.lit(0.0), n)
    return line_gap(zero, _c(u), _c(v), ones(n))


def fit(u, v) -> Column:
    """STRUCT<a, b, dist>: best scale, best offset and what is left."""
    tu, tv = center(u), center(v)
    flat = dot(tu, tu) <= TINY * dot(u, u)
    a = F.when(flat, F.lit(0.0)).otherwise(F.try_divide(dot(tu, tv), dot(tu, tu)))
    return F.struct(a.alias("a"), (mean(v) - a * mean(u)).alias("b"), norm(minus(tv, scale(tu, a))).alias("dist"))


def fit_prepared(tu, uu, mu_u, tv, mu_v) -> Column:
    """The same from mean-removed vectors, when they are columns already."""
    a = F.when(_c(uu) > 0, F.try_divide(dot(tu, tv), _c(uu))).otherwise(F.lit(0.0))
    return F.struct(a.alias("a"), (_c(mu_v) - a * _c(mu_u)).alias("b"), norm(minus(tv, scale(tu, a))).alias("dist"))


def min_error(u, v) -> Column:
    """Gap of the mean-removed v and the line of the mean-removed u."""
    return fit(u, v)["dist"]


def error_at(u, v, a, b) -> Column:
    return norm(minus(scale_shift(u, a, b), v))


def error_at_scale(u, v, a) -> Column:
    """With the best offset for the given scale."""
    return norm(minus(scale(center(u), a), center(v)))


def tolerance(v) -> Column:
    return 1e-9 * F.greatest(F.lit(1.0), norm(center(v)))


def is_similar(u, v, eps) -> Column:
    return min_error(u, v) <= eps + tolerance(v)


def rel_error(u, v) -> Column:
    return F.try_divide(min_error(u, v), norm(center(v)))


def fit_by_agg(df: DataFrame, keys: list[str], u: str, v: str) -> DataFrame:
    """The fit of rows (u, v) per key, by regression aggregates; pairs with a null are left out."""
    flat = F.coalesce(F.regr_sxx(v, u), F.lit(0.0)) <= TINY * F.sum(F.col(u) * F.col(u))
    a = F.when(flat, F.lit(0.0)).otherwise(F.regr_slope(v, u))
    left = F.regr_syy(v, u) - F.when(flat, F.lit(0.0)).otherwise(F.try_divide(F.regr_sxy(v, u) * F.regr_sxy(v, u), F.regr_sxx(v, u)))
    return df.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("n"), a.alias("a"), (F.avg(v) - a * F.avg(u)).alias("b"), F.sqrt(F.greatest(left, F.lit(0.0))).alias("dist")
    )
