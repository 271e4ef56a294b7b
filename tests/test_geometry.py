import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from shapematch import geometry as G
from shapematch import workloads


def _fit(spark, u, v):
    row = spark.createDataFrame([(u, v)], "u array<double>, v array<double>").select(G.fit("u", "v").alias("f"), G.min_error_lines("u", "v", len(u)).alias("g")).first()
    return row.f.a, row.f.b, row.f.dist, row.g


@pytest.mark.parametrize(
    "u, v, a, b, dist",
    [
        ([1, -1, 0], [1, 0, -1], 0.5, 0, 1.2247449),
        ([1, 2, 3], [3, 2, 1], -1, 4, 0),
        ([7, 7, 7], [1, 2, 3], 0, 2, math.sqrt(2)),
        ([0, 0, 0], [1, 2, 3], 0, 2, math.sqrt(2)),
        ([1, 2, 3], [5, 5, 5], 0, 5, 0),
        ([1, 2], [9, 4], -5, 14, 0),
        ([2, 0, -2], [1, -1, 0], 0.25, 0, 1.2247449),
    ],
)
def test_fit_literals(spark, u, v, a, b, dist):
    got = _fit(spark, [float(x) for x in u], [float(x) for x in v])
    assert got == pytest.approx((a, b, dist, dist), abs=1e-6)


def test_worked_example(spark):
    v = {r["name"]: list(r["v"]) for r in workloads.fig1(spark).collect()}
    assert _fit(spark, v["A"], v["B"])[:3] == pytest.approx((2, 0, 0), abs=1e-9)
    assert _fit(spark, v["A"], v["C"])[:3] == pytest.approx((1, 20, 0), abs=1e-9)
    assert _fit(spark, v["B"], v["C"])[:3] == pytest.approx((0.5, 20, 0), abs=1e-9)
    row = spark.createDataFrame([(v["A"], v["B"], v["C"])], "a array<double>, b array<double>, c array<double>").select(
        G.lp_distance("a", "b").alias("l2"), G.lp_distance("a", "c", 1).alias("l1"), G.lp_distance("a", "c", float("inf")).alias("m"), G.center("a").alias("t")
    )
    r = row.first()
    assert (r.l2, r.l1, r.m) == pytest.approx((17.9165, 100, 20), abs=1e-4)
    assert r.t == pytest.approx([-2.4, 2.6, -1.4, 4.6, -3.4])


def test_forms_agree_and_no_grid_point_is_better(spark):
    rng = np.random.default_rng(3)
    rows = [(i, rng.normal(size=8).tolist(), rng.normal(size=8).tolist()) for i in range(60)]
    df = spark.createDataFrame(rows, "id int, q array<double>, v array<double>")
    out = df.select("*", G.min_error("q", "v").alias("c"), G.min_error_lines("q", "v", 8).alias("g"), G.error_at("q", "v", F.lit(0.3), F.lit(0.1)).alias("x")).collect()
    for r in out:
        u, v = np.array(r.q), np.array(r.v)
        want = np.linalg.lstsq(np.column_stack([u, np.ones(8)]), v, rcond=None)[1][0] ** 0.5
        assert r.c == pytest.approx(want) and r.g == pytest.approx(want) and r.x >= want - 1e-12


def test_mean_removal(spark):
    r = spark.createDataFrame([([1.0, 4.0, 7.0], [2.0, 2.0, 5.0])], "x array<double>, y array<double>").select(
        G.center(G.center("x")).alias("twice"), G.center("x").alias("once"), G.center(G.shift("x", F.lit(9.0))).alias("moved"), G.total(G.center("x")).alias("zero"),
        G.center(G.plus("x", "y")).alias("both"), G.plus(G.center("x"), G.center("y")).alias("parts"),
    ).first()
    assert r.twice == pytest.approx(r.once) and r.moved == pytest.approx(r.once) and abs(r.zero) < 1e-12 and r.both == pytest.approx(r.parts)
