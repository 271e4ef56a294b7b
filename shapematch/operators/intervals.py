"""Joins on ranges of positions by buckets, and runs of overlapping matches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, key: str, start: str, at: str, length: int) -> DataFrame:
    """Rows with left.start <= right.at < left.start + length, joined on buckets of that length."""
    bucket = lambda c, k=0: F.floor(F.col(c) / length).cast("bigint") + k
    a = left.withColumn("_b", F.explode(F.array(bucket(start), bucket(start, 1))))
    b = right.withColumn("_b", bucket(at))
    return a.join(b, [key, "_b"]).filter((F.col(at) >= F.col(start)) & (F.col(at) < F.col(start) + length)).drop("_b")


def overlapping(matches: DataFrame, n: int) -> DataFrame:
    """(series_id, first, second): windows of n values that share some."""
    other = matches.select("series_id", F.col("pos").alias("second"))
    got = range_join(matches.select("series_id", F.col("pos").alias("first")), other, "series_id", "first", "second", n)
    return got.filter("second > first").select("series_id", "first", "second")


def runs(matches: DataFrame, n: int) -> DataFrame:
    """(series_id, run, first, last, matches): chains of matches that overlap their neighbours."""
    w = W.partitionBy("series_id").orderBy("pos")
    gap = F.col("pos") - F.lag("pos").over(w)
    marked = matches.withColumn("new", F.when(gap.isNull() | (gap >= n), 1).otherwise(0)).withColumn("run", F.sum("new").over(w))
    return marked.groupBy("series_id", "run").agg(F.min("pos").alias("first"), F.max("pos").alias("last"), F.count(F.lit(1)).alias("matches"))
