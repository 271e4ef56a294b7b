"""Methods that the tree is compared with."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import geometry as G
from .index_pack import Index
from .plans import settle, small
from .search import _centred, scan_windows
from .windows import CHUNK, chunk_points, extract_windows

QUERY_LIMIT = 100_000


def _near():
    return F.col("dist") <= F.col("eps") + 1e-9 * F.greatest(F.lit(1.0), F.col("ss"))


def scan_search(points: DataFrame, queries: DataFrame, n: int, formula: str = "centered") -> DataFrame:
    """Every window with every query; ``queries`` has query_id, q and eps.

    ``lines`` takes the gap of scale line and shift line, ``centered`` the point
    and line form, ``regr`` regression over rows, ``arrow`` batches of matrix
    products with an exact check of what they leave.
    """
    if formula == "centered":
        return scan_windows(extract_windows(points, n), queries)
    if formula == "lines":
        w = extract_windows(points, n).withColumn("ss", G.norm(G.center("v")))
        rows = w.join(small(settle(queries)), F.size("v") == F.size("q")).withColumn("dist", G.min_error_lines("q", "v", n)).filter(_near())
        f = G.fit("q", "v")
        return rows.select("query_id", "series_id", "pos", f["a"].alias("a"), f["b"].alias("b"), "dist")
    if formula == "regr":
        q = settle(queries.select("query_id", "eps", F.posexplode("q").alias("j", "u")))
        p = points.select("series_id", "pos", "value")
        rows = p.join(small(q), F.col("pos") >= F.col("j")).select("query_id", "eps", "series_id", (F.col("pos") - F.col("j")).alias("pos"), "u", "value")
        got = G.fit_by_agg(rows, ["query_id", "eps", "series_id", "pos"], "u", "value").filter((F.col("n") == n) & (F.col("dist") <= F.col("eps") * (1 + 1e-6) + 1.0))
        # Differences of squares only choose; the error itself is a sum of residuals.
        back = rows.join(got.select("query_id", "series_id", "pos", "a", "b"), ["query_id", "series_id", "pos"])
        res = F.col("a") * F.col("u") + F.col("b") - F.col("value")
        out = back.groupBy("query_id", "eps", "series_id", "pos", "a", "b").agg(F.sqrt(F.sum(res * res)).alias("dist"), (F.stddev_pop("value") * n**0.5).alias("ss"))
        return out.filter(_near()).select("query_id", "series_id", "pos", "a", "b", "dist")
    if formula == "arrow":
        return _arrow_scan(chunk_points(points, n), queries, n)
    raise ValueError(formula)


def _arrow_scan(chunks: DataFrame, queries: DataFrame, n: int) -> DataFrame:
    rows = _centred(queries).select("query_id", "tu", "uu", "mu_u", "eps").limit(QUERY_LIMIT + 1).collect()  # the query set, of stated size
    if len(rows) > QUERY_LIMIT:
        raise ValueError(f"more than {QUERY_LIMIT} queries; search them in blocks")
    ids, tu = np.array([r[0] for r in rows], np.int64), np.array([r[1] for r in rows], float).reshape(len(rows), -1)
    uu, mu_u, eps = (np.array([r[k] for r in rows], float) for k in (2, 3, 4))

    def run(batches):
        for batch in batches:
            out = [[], [], [], [], [], []]
            for s, start, vals in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                x = vals.values.to_numpy(zero_copy_only=False).astype(float)
                if len(x) < n or not len(ids):
                    continue
                v = np.lib.stride_tricks.sliding_window_view(x, n)[:CHUNK]
                mu = v.mean(axis=1)
                tv = v - mu[:, None]
                ss2 = np.einsum("ij,ij->i", tv, tv)
                dots = tv @ tu.T
                a = np.divide(dots, uu, out=np.zeros_like(dots), where=uu > 0)
                limit = eps[None] + 1e-9 * np.maximum(1, np.sqrt(ss2))[:, None]
                i, k = np.nonzero(ss2[:, None] - a * dots <= limit * limit + 1e-9 * ss2[:, None])
                if not len(i):
                    continue
                res = tv[i] - a[i, k][:, None] * tu[k]
                dist = np.sqrt(np.einsum("ij,ij->i", res, res))
                ok = dist <= limit[i, k]
                i, k, dist = i[ok], k[ok], dist[ok]
                for o, y in zip(out, (ids[k], np.full(len(i), s), i + start, a[i, k], mu[i] - a[i, k] * mu_u[k], dist), strict=True):
                    o.append(y)
            cols = [np.concatenate(o) if o else np.zeros(0) for o in out]
            types = [pa.int64(), pa.int64(), pa.int32(), pa.float64(), pa.float64(), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array(c.astype(t.to_pandas_dtype())) for c, t in zip(cols, types, strict=True)], ["query_id", "series_id", "pos", "a", "b", "dist"])

    shape = "query_id bigint, series_id bigint, pos int, a double, b double, dist double"
    return chunks.select(F.col("series_id").cast("bigint"), "start_pos", "vals").mapInArrow(run, shape)


def grid_search(pairs: DataFrame, a_grid: list[float], b_grid: list[float]) -> DataFrame:
    """Adds the best (a, b) of a grid to rows with id, q and v: never better than the closed form."""
    a, b = F.explode(F.array(*map(F.lit, a_grid))).alias("a"), F.explode(F.array(*map(F.lit, b_grid))).alias("b")
    rows = pairs.select("*", a).select("*", b).withColumn("dist", G.error_at("q", "v", F.col("a"), F.col("b")))
    return rows.groupBy("id").agg(F.min(F.struct("dist", "a", "b")).alias("m")).select("id", "m.a", "m.b", "m.dist")


def plain_search(windows: DataFrame, queries: DataFrame, p: float, eps: float) -> DataFrame:
    """Subsequences near the query as it is."""
    rows = windows.join(small(settle(queries)), F.size("v") == F.size("q")).withColumn("dist", G.lp_distance("q", "v", p))
    return rows.filter(F.col("dist") <= eps).select("query_id", "series_id", "pos", "dist")


def shift_only(u, v):
    """STRUCT<b, dist> with scale 1."""
    return F.struct((G.mean(v) - G.mean(u)).alias("b"), G.norm(G.minus(G.center(v), G.center(u))).alias("dist"))


def scale_only(u, v):
    """STRUCT<a, dist> with offset 0."""
    a = G._share(v, u)
    return F.struct(a.alias("a"), G.norm(G.minus(G._c(v), G.scale(u, a))).alias("dist"))


def point_range_search(index: Index, queries: DataFrame, eps: float) -> DataFrame:
    """The classical query: mean-removed windows near the mean-removed query itself, no scaling."""
    from .features import prepare
    from .search import verify

    q = settle(prepare(queries.withColumn("eps", F.lit(float(eps))), index.n, index.c, index.reduce))
    line = small(q.select("query_id", "eps", *[f"d{i}" for i in range(1, index.k + 1)]))
    out2 = sum(
        (F.pow(F.greatest(F.col(f"lo{i}") - F.col(f"d{i}"), F.col(f"d{i}") - F.col(f"hi{i}"), F.lit(0.0)), 2) for i in range(1, index.k + 1)), F.lit(0.0)
    )
    level = index.nodes.filter(F.col("level") == index.top).join(line, F.lit(True))
    for below in range(index.top - 1, -2, -1):
        front = level.filter(F.sqrt(out2) <= F.col("eps") * (1 + 1e-9)).select("query_id", F.col("node_id").alias("parent_id"))
        if below >= 0:
            level = index.nodes.filter(F.col("level") == below).join(front, "parent_id").join(line, "query_id")
    found = index.leaf_entries.join(front.withColumnRenamed("parent_id", "leaf_id"), "leaf_id").join(line, "query_id")
    gap2 = sum((F.pow(F.col(f"f{i}") - F.col(f"d{i}"), 2) for i in range(1, index.k + 1)), F.lit(0.0))
    near = found.filter(F.sqrt(gap2) <= F.col("eps") * (1 + 1e-9)).select("query_id", "series_id", "pos")
    wide = q.withColumn("eps", F.lit(1e300))
    both = verify(near, index.chunks, wide, index.n).join(small(q.select("query_id", "uu", F.col("eps").alias("limit"))), "query_id")
    # The error at scale 1: what the best scale leaves, and the rest along the query.
    dist = F.sqrt(F.col("dist") * F.col("dist") + (F.col("a") - 1) * (F.col("a") - 1) * F.col("uu"))
    return both.withColumn("dist", dist).filter(F.col("dist") <= F.col("limit")).select("query_id", "series_id", "pos", "dist")


def moving_average(points: DataFrame, w: int) -> DataFrame:
    frame = W.partitionBy("series_id").orderBy("pos").rowsBetween(-(w - 1), 0)
    return points.select("series_id", "pos", F.avg("value").over(frame).alias("value"))


def _warped(x: np.ndarray, y: np.ndarray, band: int) -> np.ndarray:
    """Time-warping distances of the rows of two tables, all rows at once."""
    n, m = x.shape[1], y.shape[1]
    before = np.full((len(x), m + 1), np.inf)
    before[:, 0] = 0
    for i in range(1, n + 1):
        now = np.full((len(x), m + 1), np.inf)
        for j in range(max(1, i - band), min(m, i + band) + 1):
            now[:, j] = (x[:, i - 1] - y[:, j - 1]) ** 2 + np.minimum(np.minimum(before[:, j - 1], before[:, j]), now[:, j - 1])
        before = now
    return np.sqrt(before[:, -1])


def dtw(band: int):
    """A pandas UDF: time-warping distance of two arrays within a band."""

    @F.pandas_udf("double")
    def warped(x: pd.Series, y: pd.Series) -> pd.Series:
        out = np.empty(len(x))
        sizes = np.array([(len(a), len(b)) for a, b in zip(x, y, strict=True)], np.int64).reshape(-1, 2)
        for n, m in np.unique(sizes, axis=0):
            some = np.flatnonzero((sizes[:, 0] == n) & (sizes[:, 1] == m))
            out[some] = _warped(np.vstack(x.iloc[some].to_list()), np.vstack(y.iloc[some].to_list()), band)
        return pd.Series(out)

    return warped
