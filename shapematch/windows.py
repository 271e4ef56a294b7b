"""Sliding windows of a series.

``frame`` is a window frame per series; ``chunk`` cuts series into chunks that
overlap by ``n - 1`` values, so that no task holds a whole series; ``conv`` is
the relational form, one row per window and offset.  A window that touches a
null or a NaN is not emitted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import geometry as G

CHUNK = 512  # values of a page of 4 KB


def _clean(points: DataFrame) -> DataFrame:
    return points.withColumn("value", F.nanvl(F.col("value").cast("double"), F.lit(None).cast("double")))


def chunk_points(points: DataFrame, n: int = 1, size: int = CHUNK) -> DataFrame:
    """(series_id, chunk_id, start_pos, vals): chunks with the first n - 1 values of what follows.

    A missing position and a null value are null in ``vals``.
    """
    at = F.expr(f"pos div {size}")
    rows = _clean(points).select("series_id", "pos", "value", F.explode(F.array_distinct(F.array(at, F.expr(f"greatest(0, pos - {n - 1}) div {size}")))).alias("chunk_id"))
    if n - 1 > size:
        raise ValueError("windows longer than a chunk need larger chunks")
    return (
        rows.groupBy("series_id", "chunk_id")
        .agg(F.map_from_entries(F.collect_list(F.struct("pos", "value"))).alias("at"), F.max("pos").alias("last"))
        .select(
            "series_id",
            F.col("chunk_id").cast("bigint").alias("chunk_id"),
            (F.col("chunk_id") * size).cast("int").alias("start_pos"),
            F.sort_array(F.transform(F.map_entries("at"), lambda e: F.struct(e["key"].alias("pos"), e["value"].alias("value")))).alias("got"),
            "last",
        )
        .withColumn("vals", F.transform("got", lambda g: g["value"]))
        .drop("got", "last")
    )


def extract_windows(points: DataFrame, n: int, stride: int = 1, strategy: str = "frame") -> DataFrame:
    """(series_id, pos, v)."""
    if strategy == "frame":
        w = W.partitionBy("series_id").orderBy("pos").rowsBetween(0, n - 1)
        out = _clean(points).select("series_id", "pos", F.collect_list("value").over(w).alias("v")).filter(F.size("v") == n)
    elif strategy == "chunk":
        chunks = chunk_points(points, n)
        starts = F.sequence(F.lit(0), F.least(F.lit(CHUNK), F.size("vals") - n + 1) - 1)
        out = (
            chunks.filter(F.size("vals") >= n)
            .select("series_id", "start_pos", "vals", F.explode(starts).alias("i"))
            .select("series_id", (F.col("start_pos") + F.col("i")).alias("pos"), F.slice("vals", F.col("i") + 1, F.lit(n)).alias("v"))
            .filter(~F.exists("v", lambda x: x.isNull()))
        )
    elif strategy == "conv":
        p = _clean(points).filter("value is not null")
        rows = p.select("series_id", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("j"), "pos", "value").withColumn("start", F.col("pos") - F.col("j"))
        got = rows.filter("start >= 0").groupBy("series_id", F.col("start").alias("pos"))
        out = got.agg(F.array_sort(F.collect_list(F.struct("j", "value"))).alias("x")).filter(F.size("x") == n)
        out = out.select("series_id", "pos", F.transform("x", lambda e: e["value"]).alias("v"))
    else:
        raise ValueError(strategy)
    return out if stride == 1 else out.filter(F.col("pos") % stride == 0)


def with_center(windows: DataFrame) -> DataFrame:
    """Adds mu, tv (mean removed) and ss (its length)."""
    return windows.withColumn("mu", G.mean("v")).withColumn("tv", G._with("v", F.col("mu"), lambda e, m: e - m)).withColumn("ss", G.norm("tv"))
