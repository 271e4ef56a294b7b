"""SQL functions with SQL bodies; the optimizer inlines them."""

from __future__ import annotations

from pyspark.sql import SparkSession

_V = "ARRAY<DOUBLE>"
# Name, parameters, result type, body.
FUNCTIONS = (
    ("sm_dot", f"x {_V}, y {_V}", "DOUBLE", "aggregate(zip_with(x, y, (a, b) -> a * b), 0D, (s, e) -> s + e)"),
    ("sm_norm", f"x {_V}", "DOUBLE", "sqrt(aggregate(x, 0D, (s, e) -> s + e * e))"),
    ("sm_mean", f"x {_V}", "DOUBLE", "aggregate(x, 0D, (s, e) -> s + e) / size(x)"),
    ("sm_center", f"x {_V}", _V, "zip_with(x, array_repeat(sm_mean(x), size(x)), (e, m) -> e - m)"),
    ("sm_scale_shift", f"x {_V}, a DOUBLE, b DOUBLE", _V, "zip_with(x, array_repeat(struct(a AS a, b AS b), size(x)), (e, k) -> e * k.a + k.b)"),
    ("sm_lp", f"x {_V}, y {_V}, p DOUBLE", "DOUBLE", "power(aggregate(zip_with(zip_with(x, y, (a, b) -> abs(a - b)), array_repeat(p, size(x)), (g, q) -> power(g, q)), 0D, (s, e) -> s + e), 1D / p)"),
    ("sm_scale", f"u {_V}, v {_V}", "DOUBLE", "CASE WHEN sm_dot(sm_center(u), sm_center(u)) <= 1e-20 * sm_dot(u, u) THEN 0D ELSE try_divide(sm_dot(sm_center(u), sm_center(v)), sm_dot(sm_center(u), sm_center(u))) END"),
    ("sm_min_error", f"u {_V}, v {_V}", "DOUBLE", "sm_norm(zip_with(sm_center(v), sm_scale_shift(sm_center(u), sm_scale(u, v), 0D), (a, b) -> a - b))"),
    ("sm_fit", f"u {_V}, v {_V}", "STRUCT<a: DOUBLE, b: DOUBLE, dist: DOUBLE>", "named_struct('a', sm_scale(u, v), 'b', sm_mean(v) - sm_scale(u, v) * sm_mean(u), 'dist', sm_min_error(u, v))"),
    ("sm_similar", f"u {_V}, v {_V}, eps DOUBLE", "BOOLEAN", "sm_min_error(u, v) <= eps + 1e-9 * greatest(1D, sm_norm(sm_center(v)))"),
)


def register(spark: SparkSession) -> list[str]:
    for name, params, kind, body in FUNCTIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({params}) RETURNS {kind} RETURN {body}")
    return [f[0] for f in FUNCTIONS]
