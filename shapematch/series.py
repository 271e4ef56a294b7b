"""Series from the given tables: (kind, series_id, pos, value), pos dense from 0.

Values are sums and maxima of whole cents, so that every engine gets the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cents(x: str) -> Column:
    return F.round(F.col(x) * 100).cast("bigint")


def _numbered(df: DataFrame, kind: str, order: list[str]) -> DataFrame:
    w = W.partitionBy("series_id").orderBy(*order)
    return df.select(F.lit(kind).alias("kind"), F.col("series_id").cast("bigint").alias("series_id"), (F.row_number().over(w) - 1).cast("int").alias("pos"), "value")


def _walk(df: DataFrame, order: list[str]) -> DataFrame:
    """Running sum of what whole cents exceed the (whole) mean of their series."""
    all_of = W.partitionBy("series_id")
    mean = F.expr("total div many")
    upto = all_of.orderBy(*order).rowsBetween(W.unboundedPreceding, 0)
    df = df.withColumns({"total": F.sum("c").over(all_of), "many": F.count(F.lit(1)).over(all_of)})
    return df.withColumn("value", F.sum(F.col("c") - mean).over(upto) / F.lit(100.0))


def _supplier_days(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return li.groupBy(F.col("l_suppkey").alias("series_id"), F.col("l_shipdate").alias("day")).agg(F.max(cents("l_extendedprice")).alias("c"))


def supplier_high(spark, sf_dir):
    return _numbered(_supplier_days(spark, sf_dir).withColumn("value", F.col("c") / F.lit(100.0)), "supplier_high", ["day"])


def supplier_walk(spark, sf_dir):
    return _numbered(_walk(_supplier_days(spark, sf_dir), ["day"]), "supplier_walk", ["day"])


def _user_events(spark, sf_dir):
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("series_id"), "ts", "event_id", "value", cents("value").alias("c"))


def event_user(spark, sf_dir):
    return _numbered(_user_events(spark, sf_dir), "event_user", ["ts", "event_id"])


def event_walk(spark, sf_dir):
    return _numbered(_walk(_user_events(spark, sf_dir), ["ts", "event_id"]), "event_walk", ["ts", "event_id"])


def event_hourly(spark, sf_dir):
    """Per event type, cents per hour on the dense grid from the first to the last hour; 0 where empty."""
    e = table(spark, sf_dir, "events").select("event_type", F.date_trunc("hour", F.col("ts").cast("timestamp")).alias("hour"), cents("value").alias("c"))
    span = e.agg(F.min("hour").alias("lo"), F.max("hour").alias("hi"))
    types = e.select("event_type").distinct().withColumn("series_id", F.row_number().over(W.orderBy("event_type")) - 1)
    hours = span.select(F.posexplode(F.expr("sequence(lo, hi, interval 1 hour)")).alias("pos", "hour"))
    grid = types.join(F.broadcast(hours), F.lit(True))  # hours of the covered period, not rows
    sums = e.groupBy("event_type", "hour").agg(F.sum("c").alias("c"))
    got = grid.join(sums, ["event_type", "hour"], "left")
    return got.select(F.lit("event_hourly").alias("kind"), F.col("series_id").cast("bigint").alias("series_id"), F.col("pos").cast("int").alias("pos"), (F.coalesce("c", F.lit(0)) / F.lit(100.0)).alias("value"))


def cust_month(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("series_id"), F.date_trunc("month", F.col("o_orderdate").cast("timestamp")).alias("month"), cents("o_totalprice").alias("c"))
    per = o.groupBy("series_id", "month").agg((F.sum("c") / F.lit(100.0)).alias("value"))
    return _numbered(per, "cust_month", ["month"])


def flag_lines(spark, sf_dir):
    """(name, pos, value): mean cents by return flag and line number."""
    li = table(spark, sf_dir, "lineitem").groupBy(F.col("l_returnflag").alias("name"), F.col("l_linenumber").alias("pos"))
    return li.agg((F.sum(cents("l_extendedprice")).cast("double") / F.count(F.lit(1))).alias("value"))


def part_day(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("series_id"), "l_shipdate").agg((F.max(cents("l_extendedprice")) / F.lit(100.0)).alias("value"))
    return _numbered(li, "part_day", ["l_shipdate"])


def embed_whole(spark, sf_dir):
    """(vec_id, v, label): whole sequences."""
    return table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"), "label")


def conv_len(spark, sf_dir):
    c = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("series_id"), "turn", F.length("text").cast("double").alias("value"))
    return _numbered(c, "conv_len", ["turn"])


def doc_sent_len(spark, sf_dir):
    d = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("series_id"), F.posexplode(F.split("text", r"\.")).alias("n", "s"))
    d = d.withColumn("value", F.length(F.trim("s")).cast("double")).filter("value > 0")
    return _numbered(d, "doc_sent_len", ["n"])


KINDS = {f.__name__: f for f in (supplier_high, supplier_walk, event_user, event_walk, event_hourly, cust_month, part_day, conv_len, doc_sent_len)}
