"""Connected components by joins: every node ends up with the smallest id it can reach.

Alternating large-star and small-star steps (a published scheme): a step links
neighbours to the smallest id around them, so paths shorten quickly and no
neighbourhood is ever gathered in one place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle


def _least(sym: DataFrame) -> DataFrame:
    return sym.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    sym = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return sym.join(_least(sym), "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    return (
        down.join(least, "u")
        .select(F.col("v").alias("u"), F.col("m").alias("v"))
        .unionByName(least.select("u", F.col("m").alias("v")))
    )


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component) for every node of the edges but the smallest of each component."""
    edges = settle(edges.select(F.col(a).alias("u"), F.col(b).alias("v")).filter("u <> v").distinct())
    state = None
    while True:
        edges = settle(_small_star(_large_star(edges)).filter("u <> v").distinct())
        row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(row) == state:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
        state = tuple(row)
