"""Short feature vectors of windows by orthonormal rows, so that no gap grows.

``fourier`` takes the real parts of coefficients 1..c (two numbers each, one at
the highest frequency of an even length), ``paa`` means of pieces, ``none`` the
mean-removed window itself.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import geometry as G
from .windows import CHUNK, chunk_points


def rows_of(n: int, c: int = 3, reduce: str = "fourier") -> np.ndarray:
    t = np.arange(n)
    if reduce == "fourier":
        out = []
        for f in range(1, c + 1):
            if 2 * f > n:
                raise ValueError("a window of n values has n // 2 frequencies")
            w = 2 * np.pi * f * t / n
            out += [np.cos(w) * np.sqrt(1 / n)] if 2 * f == n else [np.cos(w) * np.sqrt(2 / n), -np.sin(w) * np.sqrt(2 / n)]
        return np.array(out)
    if reduce == "paa":
        return np.array([(t * 2 * c // n == k) / np.sqrt(max(1, (t * 2 * c // n == k).sum())) for k in range(2 * c)])
    if reduce == "none":
        return np.eye(n)
    raise ValueError(reduce)


def names(k: int) -> list[str]:
    return [f"f{i + 1}" for i in range(k)]


def literal(row) -> Column:
    return F.array(*[F.lit(float(x)) for x in row])


def features_expr(tv, matrix: np.ndarray) -> list[Column]:
    """Feature columns of a mean-removed array, by dot products with constants."""
    return [G.dot(tv, literal(r)).alias(f"f{i + 1}") for i, r in enumerate(matrix)]


def window_features(points: DataFrame, n: int, c: int = 3, reduce: str = "fourier") -> DataFrame:
    """(series_id, pos, mu, ss, f1..fk) of every window, in batches of chunks."""
    return chunk_features(chunk_points(points, n), n, c, reduce)


def chunk_features(chunks: DataFrame, n: int, c: int = 3, reduce: str = "fourier") -> DataFrame:
    """The same from chunks."""
    matrix = rows_of(n, c, reduce)
    cols = names(len(matrix))

    def run(batches):
        for batch in batches:
            ids, begins, lists = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
            out_id, out_pos, parts = [], [], []
            for i, (s, b) in enumerate(zip(ids, begins, strict=True)):
                x = lists[i].values.to_numpy(zero_copy_only=False).astype(float)
                if len(x) < n:
                    continue
                v = np.lib.stride_tricks.sliding_window_view(x, n)[:CHUNK]
                good = ~np.isnan(v).any(axis=1)
                v = v[good]
                mu = v.mean(axis=1)
                tv = v - mu[:, None]
                parts.append(np.column_stack([mu, np.sqrt(np.einsum("ij,ij->i", tv, tv)), tv @ matrix.T]))
                out_id.append(np.full(len(v), s))
                out_pos.append(np.flatnonzero(good) + b)
            m = np.vstack(parts) if parts else np.zeros((0, 2 + len(cols)))
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(np.concatenate([np.zeros(0, np.int64), *out_id]).astype(np.int64)),
                    pa.array(np.concatenate([np.zeros(0, np.int64), *out_pos]).astype(np.int32)),
                    *[pa.array(np.ascontiguousarray(m[:, k])) for k in range(m.shape[1])],
                ],
                ["series_id", "pos", "mu", "ss", *cols],
            )

    shape = "series_id bigint, pos int, mu double, ss double, " + ", ".join(f"{c} double" for c in cols)
    return chunks.select(F.col("series_id").cast("bigint"), "start_pos", "vals").mapInArrow(run, shape)


def prepare(queries: DataFrame, n: int, c: int = 3, reduce: str = "fourier") -> DataFrame:
    """Adds mu_u, tu, uu and the direction d1..dk; other columns (eps, limits) stay.

    A query without direction gets zeros; its line is the origin.
    """
    matrix = rows_of(n, c, reduce)
    df = queries.filter(F.size("q") == n).withColumn("mu_u", G.mean("q")).withColumn("tu", G._with("q", F.col("mu_u"), lambda e, m: e - m))
    df = df.withColumn("uu", G.dot("tu", "tu")).withColumn("uu", F.when(F.col("uu") <= G.TINY * G.dot("q", "q"), F.lit(0.0)).otherwise(F.col("uu")))
    parts = [F.when(F.col("uu") > 0, x).otherwise(F.lit(0.0)).alias(f"d{i + 1}") for i, x in enumerate(features_expr("tu", matrix))]
    return df.select("*", *parts)
