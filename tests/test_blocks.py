"""Clustered blocks against the scan, and their tests against each other."""

import numpy as np
import pytest
from paths import SF
from pyspark.sql import functions as F

from shapematch import baselines, blocks, penetrate, search, series, workloads
from shapematch.features import prepare
from shapematch.index_dynamic import build_dynamic
from shapematch.index_pack import build_packed
from shapematch.plans import settle
from shapematch.sources import io


@pytest.fixture(scope="module")
def walk(spark):
    return settle(series.supplier_walk(spark, SF))


@pytest.fixture(scope="module")
def index(walk):
    return build_packed(walk, 32)


def _keys(df):
    return sorted((r.query_id, r.series_id, r.pos) for r in df.collect())


def test_all_methods_equal_the_scan(walk, index):
    q = settle(workloads.planted(walk, 32, range(100)))
    for eps in (0.0, 50e3, 105e3, 145e3):
        asked = q.withColumn("eps", F.lit(eps))
        want = _keys(baselines.scan_search(walk, asked, 32, "arrow"))
        for method in blocks.METHODS:
            assert _keys(search.range_search(index, asked, method=method)) == want, (eps, method)


def test_tree_alone_equals_the_product(walk, index):
    """Without the switch to a matrix product, and with nothing else."""
    q = settle(prepare(workloads.planted(walk, 32, range(20)).withColumn("eps", F.lit(105e3)), 32))
    held = next(blocks.Queries.batches(q, index.k, None, None))
    for row in index.blocks.collect():
        b = blocks.Block(row.asDict(), 32, index.k)
        both = [b.search(held, product=x) for x in (False, True)]
        got = [sorted(zip(x[0].tolist(), x[1].tolist(), strict=True)) for x in both]
        assert got[0] == got[1]


def test_joins_equal_blocks(walk, index):
    q = settle(workloads.planted(walk, 32, range(0, 100, 9))).withColumn("eps", F.lit(95e3))
    want = _keys(search.range_search(index, q))
    assert _keys(search.joined_search(index, settle(prepare(q, 32)))) == want
    tiles = build_packed(walk, 32, order="tile")
    assert _keys(search.joined_search(tiles, settle(prepare(q, 32)))) == want


def test_cut_queries_and_no_query(walk, index, monkeypatch):
    q = settle(workloads.planted(walk, 32, range(10))).withColumn("eps", F.lit(50e3))
    want = _keys(search.range_search(index, q))
    cut = blocks.Queries.batches
    monkeypatch.setattr(blocks.Queries, "batches", classmethod(lambda cls, p, k, low, high: cut.__func__(cls, p, k, low, high, 3)))
    assert _keys(search.range_search(index, q)) == want
    assert _keys(search.range_search(index, q.limit(0))) == []


def test_gaps_against_ternary_search():
    rng = np.random.default_rng(3)
    lo = rng.normal(size=(200, 4))
    hi = lo + rng.random((200, 4))
    d = rng.normal(size=(200, 4))
    d[:5] = 0
    got = blocks.line_box_gaps(lo, hi, d, 80)
    want = [penetrate.line_box_gap(a, b, c) for a, b, c in zip(lo, hi, d, strict=True)]
    assert np.allclose(got, want, atol=1e-6)


def test_neighbours_equal_a_full_scan(walk, index):
    q = settle(workloads.planted(walk, 32, (0, 3, 55)))
    got = {(r.query_id, r.rank): round(r.dist, 3) for r in search.knn(index, q, 7).collect()}
    far = baselines.scan_search(walk, q.withColumn("eps", F.lit(1e12)), 32, "arrow").toPandas()
    want = {(i, k + 1): round(x, 3) for i, g in far.groupby("query_id") for k, x in enumerate(sorted(g["dist"])[:7])}
    assert got == want
    grown = build_dynamic(walk.filter("series_id = 1"), 32)
    near = search.knn(grown, q.limit(1), 3).collect()
    assert [r.rank for r in sorted(near, key=lambda r: r.rank)] == [1, 2, 3] and {r.series_id for r in near} == {1}


def test_nulls_and_short_series(spark):
    rows = [(1, i, x) for i, x in enumerate([1.0, 2.0, None, 4.0, 5.0, 7.0, 1.0])] + [(2, 0, 1.0), (3, 0, 8.0), (3, 1, 10.0), (3, 2, 14.0)]
    p = spark.createDataFrame(rows, "series_id bigint, pos int, value double")
    q = spark.createDataFrame([(0, [1.0, 2.0, 4.0], 0.0), (1, [3.0, 3.0, 3.0], 100.0)], "query_id int, q array<double>, eps double")
    assert _keys(search.range_search(build_packed(p, 3, 1), q)) == [(0, 1, 3), (0, 3, 0), (1, 1, 3), (1, 1, 4), (1, 3, 0)]
    assert _keys(search.range_search(build_packed(p.limit(0), 3, 1), q)) == []


def test_written_index_reads_back(walk, index, spark, tmp_path):
    q = settle(workloads.planted(walk, 32, range(5))).withColumn("eps", F.lit(95e3))
    io.write_index(index, str(tmp_path / "i"), tree=False)
    assert _keys(search.range_search(io.read_index(spark, str(tmp_path / "i")), q)) == _keys(search.range_search(index, q))


def test_any_length(walk, spark):
    indexes = [build_packed(walk, 16), build_packed(walk, 32)]
    lens = (12, 16, 40, 64)
    parts = [workloads.planted(walk, n, (2,)).select((F.col("query_id") + n).alias("query_id"), "q") for n in lens]
    q = settle(parts[0].union(parts[1]).union(parts[2]).union(parts[3]))
    want = []
    for n in lens:
        want += _keys(baselines.scan_search(walk, q.filter(F.size("q") == n).withColumn("eps", F.lit(4000.0)), n, "arrow"))
    assert _keys(search.search_any(indexes, q, 4000.0)) == sorted(want)
    assert search.choose_index(indexes, 40).n == 32 and search.choose_index(indexes, 12) is None


def test_cpu_of_single_queries(walk, index):
    """Every way finds the same, and says what it took."""
    q = settle(prepare(workloads.planted(walk, 32, range(12)).withColumn("eps", F.lit(0.0)), 32))
    got = {m: blocks.search_cpu(index.blocks, q, index.k, m).agg(F.sum("cpu_s").alias("s"), F.sum("matches").alias("n")).first() for m in ("scan", "slab", "spheres", "chooser")}
    assert {r.n for r in got.values()} == {12} and all(r.s > 0 for r in got.values())
