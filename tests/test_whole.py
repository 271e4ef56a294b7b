"""Queries over all embeddings, and the whole sweep of the experiments."""

import duckdb
import numpy as np
from pyspark.sql import functions as F

from shapematch import blocks, catalog, index_pack, measures
from shapematch import search as S
from shapematch import workloads as WL
from shapematch.features import prepare, rows_of
from shapematch.index_pack import build_packed

COUNT = 260


def test_embedding_queries_take_every_row(spark, tmp_path):
    rng = np.random.default_rng(5)
    v = rng.normal(size=(COUNT, 64))
    v[230:] = 2 * v[:30] + 0.4 * rng.normal(size=(30, 64))
    v = (v / np.linalg.norm(v, axis=1)[:, None]).astype(np.float32)
    spark.createDataFrame([(i, x.tolist(), i % 3) for i, x in enumerate(v)], "vec_id bigint, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    t = v.astype(float) - v.astype(float).mean(axis=1)[:, None]
    size = np.linalg.norm(t, axis=1)
    dist = np.sqrt(np.maximum(0, size[None, :] ** 2 - (t @ t.T / size[:, None]) ** 2))  # [query, vector]
    np.fill_diagonal(dist, np.inf)
    d = str(tmp_path)
    got = {(r.left_id, r.right_id) for r in catalog.similarity_join_embed_all(spark, d).collect()}
    assert got == set(zip(*map(list, np.nonzero(dist <= 0.93)), strict=True)) and max(got)[0] >= 200
    asked = range(0, COUNT, 20)
    got = {(r.query_id, r.vec_id) for r in catalog.whole_search_embed_all(spark, d).collect()}
    assert got == {(q, x) for q in asked for x in np.flatnonzero(dist[q] <= 0.9)}
    got = {(r.query_id, r.rank): r.vec_id for r in catalog.knn_embeddings_all(spark, d).collect()}
    assert got == {(q, k + 1): x for q in asked for k, x in enumerate(np.argsort(dist[q])[:5])}


def test_pages_over_the_whole_sweep(spark):
    rows = {r.eps: r for r in catalog.figure_pages(spark, "/root/testdata/sf0.001").collect()}
    assert set(rows) == set(WL.LADDER) and rows[145e3].data_pages > rows[95e3].data_pages


def test_whole_search_in_turns_and_of_several_lengths(spark, monkeypatch):
    """Turns of few queries, small products, vectors of two lengths, ties, nulls, and a constant query."""
    monkeypatch.setattr(S, "WHOLE_QUERIES", 7)
    monkeypatch.setattr(S, "WHOLE_ROWS", 40)
    rng = np.random.default_rng(8)
    rows = [(i, rng.normal(size=8 if i % 3 else 6).tolist()) for i in range(90)]
    rows += [(90 + i, rows[i][1]) for i in range(10)] + [(100, [1.0] * 8), (101, None), (102, [1.0, None] * 4)]
    e = spark.createDataFrame(rows, "vec_id bigint, v array<double>")
    q = e.filter("vec_id % 5 = 0").selectExpr("vec_id query_id", "v q")
    known = {i: np.array(x, float) for i, x in rows if x and None not in x}
    want = {}
    for i, x in known.items():
        for j, y in known.items():
            if i % 5 == 0 and i != j and len(x) == len(y):
                u, t = x - x.mean(), y - y.mean()
                a = u @ t / (u @ u) if u @ u > 1e-12 else 0.0
                want[i, j] = np.linalg.norm(t - a * u)
    got = {(r.query_id, r.vec_id): r.dist for r in S.whole_search(e, q, 1.5).collect() if r.query_id != r.vec_id}
    near = {k: d for k, d in want.items() if d <= 1.5}
    assert got.keys() == near.keys() and np.allclose([got[k] for k in near], list(near.values()), atol=1e-6)
    found = [(r.query_id, round(r.dist * 1e6), r.vec_id) for r in S.whole_search(e, q, 1e9, nearest=3).collect()]
    for i in {k[0] for k in want}:
        assert sorted(x for x in found if x[0] == i)[:3] == sorted((i, round(d * 1e6), j) for (k, j), d in want.items() if k == i)[:3]


def test_first_example_reads_its_table(spark):
    """The mean prices by line number of each return flag, fitted pair by pair, against SQL."""
    con = duckdb.connect()
    con.sql("create view lineitem as select * from '/root/testdata/sf0.001/lineitem.parquet'")
    df = catalog.fig1_example(spark, "/root/testdata/sf0.001")
    assert sorted(map(tuple, df.collect())) == sorted(con.sql(catalog.oracles()["fig1_example"]).fetchall()) and df.count() == 3


def _counted(monkeypatch, module, name):
    calls, real = [], getattr(module, name)
    monkeypatch.setattr(module, name, lambda *a, **b: (calls.append(name), real(*a, **b))[1])
    return calls


def test_costs_of_the_sweep_take_one_pass_per_method(spark, monkeypatch):
    """Against queries taken one by one, with the tests that take any number of pairs."""
    planted, passes = _counted(monkeypatch, WL, "planted"), _counted(monkeypatch, blocks, "_per_block")
    got = {(r.eps, r.method): r for r in catalog.method_costs(spark, "/root/testdata/sf0.001").collect()}
    assert len(got) == len(WL.LADDER) * len(blocks.METHODS) and (len(planted), len(passes)) == (1, len(blocks.METHODS))
    p = catalog._walk(spark, "/root/testdata/sf0.001")
    index = build_packed(p, 32)
    held = [blocks.Block(r.asDict(), 32, index.k) for r in index.blocks.collect()]
    for eps in (0.0, 105e3):
        q = next(blocks.Queries.batches(prepare(catalog._walk_queries(p, eps, range(100)), 32), index.k, None, None))
        for method in blocks.METHODS:
            want = np.zeros(5)
            for b in held:
                leaf, line, tested, met = b.crossed(q, np.arange(100), method)
                f, d = b.feats[: len(b.places)].astype(float), q.d
                off = np.linalg.norm(f[:, None] - (f @ d.T / (d * d).sum(1))[..., None] * d[None], axis=2)
                under = np.repeat(np.arange(len(b.boxes[0])), np.diff(np.arange(len(b.boxes[0]) + 1) * len(f) // len(b.boxes[0])))
                crossed = np.zeros((len(b.boxes[0]), 100), bool)
                crossed[leaf, line] = True
                e, k = np.nonzero(crossed[under] & (off <= eps * (1 + 1e-9) + 1e-6 * np.linalg.norm(f, axis=1)[:, None] + 1e-9 * max(1.0, b.longest)))
                series, pos = b.named(b.places[e])
                want += tested, met + 100, len(leaf), len(e), len(set(zip(k.tolist(), series.tolist(), (pos // 512).tolist(), strict=True)))
            assert np.allclose([got[eps, method][c] for c in blocks.COSTS], want / 100), (eps, method)


def test_cpu_of_the_sweep_takes_one_pass_per_set(spark, monkeypatch):
    planted, passes = _counted(monkeypatch, WL, "planted"), _counted(monkeypatch, blocks, "_per_block")
    rows = catalog.figure_cpu(spark, "/root/testdata/sf0.001").collect()
    assert len(rows) == len(WL.LADDER) * 4 and (len(planted), len(passes)) == (1, 4)
    found = {eps: {r.matches for r in rows if r.eps == eps} for eps in WL.LADDER}
    assert all(len(x) == 1 for x in found.values()) and all(r.cpu_s > 0 for r in rows)


def test_scan_of_one_query_copies_no_window(spark):
    """Far offsets, constant and null windows, and windows of several lengths."""
    rng = np.random.default_rng(4)
    for n in (3, 16, 37):
        x = np.cumsum(rng.normal(size=700)) + 1e7
        x[100:180] = 5.0
        x[300] = np.nan
        row = blocks.make_block([(1, 0, x[: 512 + n - 1]), (1, 512, x[512:])], n, rows_of(n, 1), 20)
        b = blocks.Block(dict(zip(blocks.NAMES, [0, *row], strict=True)), n, 2)
        for eps in (0.0, 2.0, 30.0):
            u = np.vstack([2 * x[5 : 5 + n] + 1, np.cos(np.arange(n))])
            tu = u - u.mean(axis=1)[:, None]
            q = blocks.Queries(np.arange(2), tu, (tu * tu).sum(1), u.mean(axis=1), np.full(2, eps), np.zeros((2, 2)))
            every = [b._fits(*(np.tile(b.places, 2), np.repeat([0, 1], len(b.places))), q), b._fits(*b._product(q, np.arange(2)), q)]
            got = [sorted(zip(f[0].tolist(), f[1].tolist(), strict=True)) for f in every]
            assert got[0] == got[1] and got[0]
        assert len(b._product(q.take(0), np.array([0]))[0]) <= len(b.places) and "_lying" in vars(b)


def test_overlap_keeps_neither_blocks_nor_entries(spark, monkeypatch):
    """Boxes of the tree, dealt in turns, against the tree with its entries, and its siblings against a join."""
    p = catalog._walk(spark, "/root/testdata/sf0.001")
    sides = [f"{x}{i}" for x in ("lo", "hi") for i in range(1, 15)]
    nodes = {}
    for parts in ("1", "4"):
        monkeypatch.setattr(spark.conf, "get", lambda key, *a, parts=parts, real=type(spark.conf).get: parts if key == "spark.sql.shuffle.partitions" else real(spark.conf, key, *a))
        index = build_packed(p, 32, 7, boxes_only=True)
        nodes[parts] = index.nodes.orderBy("level", "node_id").collect()
        low = [r for r in nodes[parts] if r.level == 0]
        assert sum(r.fill for r in low) == windows_of(p, 32) and max(r.fill for r in nodes[parts]) <= 20
        assert [r.node_id for r in low] == list(range(len(low)))
        a = index.nodes.filter("parent_id is not null")
        b = a.selectExpr("level", "parent_id", "node_id other", *[f"{c} o_{c}" for c in sides])
        meet = " and ".join(f"lo{i} <= o_hi{i} and o_lo{i} <= hi{i}" for i in range(1, 15))
        want = a.join(b, ["level", "parent_id"]).filter("node_id < other").groupBy("level").agg(F.count("*").alias("pairs"), F.expr(f"count_if({meet})").alias("overlapping"))
        assert sorted(map(tuple, measures.sibling_overlap(index).collect())) == sorted(map(tuple, want.collect()))
        if parts == "1":
            whole = build_packed(p, 32, 7).nodes.orderBy("level", "node_id").select(*index.nodes.columns).collect()
            assert whole == nodes[parts]
    for name in ("build_blocks", "build_tree"):
        monkeypatch.setattr(index_pack, name, None)
    assert {r.dims for r in catalog.overlap_by_dim(spark, "/root/testdata/sf0.001").collect()} == {2, 6, 10, 14}


def windows_of(p, n):
    return sum(max(0, r["count"] - n + 1) for r in p.groupBy("series_id").count().collect())
