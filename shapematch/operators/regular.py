"""Regular time steps from irregular ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def resample(points: DataFrame, step: str, agg: Column) -> DataFrame:
    return points.groupBy("series_id", F.window("ts", step).start.alias("ts")).agg(agg.alias("value"))


def fill(points: DataFrame, step: str, method: str = "locf") -> DataFrame:
    """A row per step from the first to the last; ``locf`` holds, ``zero`` puts 0, ``linear`` draws a line."""
    span = points.groupBy("series_id").agg(F.min("ts").alias("lo"), F.max("ts").alias("hi"))
    grid = span.select("series_id", F.explode(F.expr(f"sequence(lo, hi, {step})")).alias("ts"))
    rows = grid.join(points.select("series_id", "ts", "value"), ["series_id", "ts"], "left")
    w = W.partitionBy("series_id").orderBy("ts")
    held = F.last("value", ignorenulls=True).over(w)
    if method == "zero":
        return rows.withColumn("value", F.coalesce("value", F.lit(0)))
    if method == "locf":
        return rows.withColumn("value", held)
    if method == "linear":
        ahead = w.rowsBetween(0, W.unboundedFollowing)
        t0 = F.last(F.when(F.col("value").isNotNull(), F.unix_timestamp("ts")), ignorenulls=True).over(w)
        t1 = F.first(F.when(F.col("value").isNotNull(), F.unix_timestamp("ts")), ignorenulls=True).over(ahead)
        nxt = F.first("value", ignorenulls=True).over(ahead)
        return rows.withColumn("value", F.when(t1 > t0, held + (nxt - held) * (F.unix_timestamp("ts") - t0) / (t1 - t0)).otherwise(held))
    raise ValueError(method)


def returns(points: DataFrame, log: bool = False) -> DataFrame:
    before = F.lag("value").over(W.partitionBy("series_id").orderBy("pos"))
    return points.withColumn("value", F.ln(F.try_divide(F.col("value"), before)) if log else F.col("value") - before)


def dedupe_ties(points: DataFrame) -> DataFrame:
    """One value per time: the mean of those that share it."""
    return points.groupBy("series_id", "ts").agg(F.avg("value").alias("value"))


def asof(left: DataFrame, right: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """Each left row with the last right row at or before it: one sort of both, no join."""
    rows = left.select(key, at, F.lit(1).alias("_side"), *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values])
    rows = right.select(key, at, F.lit(0).alias("_side"), *values).unionByName(rows)
    w = W.partitionBy(key).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, 0)
    packed = F.last(F.when(F.col("_side") == 0, F.struct(*values)), ignorenulls=True).over(w)
    got = rows.withColumn("_got", packed).filter("_side = 1")
    return got.select(key, at, *[F.col("_got")[v].alias(v) for v in values])
