import numpy as np
import pytest
from paths import SF
from pyspark.sql import functions as F

from shapematch import baselines, penetrate, search, series, windows, workloads
from shapematch.index_dynamic import build_dynamic
from shapematch.index_pack import build_packed, check_invariants
from shapematch.plans import settle


@pytest.fixture(scope="module")
def walk(spark):
    return settle(series.supplier_walk(spark, SF))


@pytest.fixture(scope="module")
def index(walk):
    return build_packed(walk, 32)


def _rows(df):
    return {(r.query_id, r.series_id, r.pos): r for r in df.collect()}


def test_windows_skip_nulls_and_short_series(spark):
    rows = [(1, i, x) for i, x in enumerate([1.0, 2.0, None, 4.0, 5.0, 6.0])] + [(2, 0, 1.0), (2, 1, 2.0), (3, 0, float("nan")), (3, 1, 1.0), (3, 2, 2.0)]
    p = spark.createDataFrame(rows, "series_id bigint, pos int, value double")
    for how in ("frame", "chunk", "conv"):
        got = [(r.series_id, r.pos, list(r.v)) for r in windows.extract_windows(p, 3, strategy=how).collect()]
        assert got == [(1, 3, [4.0, 5.0, 6.0])], how


def test_sets_agree_and_planted_truth(spark, walk, index):
    q = settle(workloads.planted(walk, 32, [*range(6), 50, 51]))
    for eps in (0.0, 95e3):
        asked = q.withColumn("eps", F.lit(eps))
        scan = _rows(baselines.scan_search(walk, asked, 32, "arrow"))
        assert scan.keys() == _rows(search.range_search(index, asked)).keys() == _rows(search.range_search(index, asked, method="spheres")).keys()
        best = {}
        for r in scan.values():
            best[r.query_id] = min(best.get(r.query_id, (9e99,)), (r.dist, r.a, r.b))
        for i in range(6):
            a, b = workloads.SCALES[i % 4], (i % 7 - 3) * 1000.0
            assert best[i][1:] == pytest.approx((1 / a, -b / a), rel=1e-6, abs=1e-3)


def test_invariants(index):
    assert tuple(check_invariants(index).first()) == (0, 0, 0, 0)


def test_insertion_trees_find_the_same(spark):
    p = settle(series.event_user(spark, SF))
    q = settle(workloads.planted(p, 16, range(4))).withColumn("eps", F.lit(80.0))
    want = _rows(baselines.scan_search(p, q, 16, "arrow")).keys()
    for split, again in (("rstar", 6), ("quadratic", 0), ("linear", 0)):
        assert _rows(search.range_search(build_dynamic(p, 16, split=split, reinsert=again), q)).keys() == want


def test_pushed_scale_limit_equals_filter(walk, index):
    q = settle(workloads.planted(walk, 32, range(4))).withColumn("eps", F.lit(105e3))
    limits = search.CostBound(a_min=0.4, a_max=2.5)
    assert _rows(search.range_search(index, q, bounds=limits, pushdown=True)).keys() == _rows(search.range_search(index, q, bounds=limits)).keys()


def test_box_tests_against_sampling(spark):
    rng = np.random.default_rng(0)
    rows = []
    for _ in range(200):
        lo = rng.integers(-4, 4, 2).astype(float)
        rows.append(tuple(map(float, (*lo, *(lo + rng.integers(0, 4, 2)), *rng.integers(-2, 3, 2), rng.integers(0, 2)))))
    df = spark.createDataFrame(rows, "lo1 double, lo2 double, hi1 double, hi2 double, d1 double, d2 double, eps double")
    lo, hi, d = ([F.col(f"{x}{i}") for i in (1, 2)] for x in ("lo", "hi", "d"))
    out = df.select("*", penetrate.slab_hits(lo, hi, d, F.col("eps")).alias("hit"), penetrate.sphere_screen(lo, hi, d, F.col("eps")).alias("s")).collect()
    for r in out:
        want = penetrate.penetrates_bruteforce((r.lo1, r.lo2), (r.hi1, r.hi2), (r.d1, r.d2), r.eps, 40001)
        if want:
            assert r.hit and r.s != "reject"
        if not r.hit:
            assert not want and r.s != "accept"


def test_long_queries(spark):
    p = settle(series.event_hourly(spark, SF))
    q = settle(workloads.planted(p, 40, range(3)))
    got = _rows(search.long_search(build_packed(p, 16), q, 40, 1200.0)).keys()
    assert got == _rows(baselines.scan_search(p, q.withColumn("eps", F.lit(1200.0)), 40, "arrow")).keys()
