"""Planted query sets and the experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

# Scale factors of the planted queries, in turn, and the error bounds of the sweep.
SCALES = (0.5, 2.0, -1.0, 3.0)
LADDER = (0.0, 25e3, 50e3, 95e3, 105e3, 120e3, 145e3)
AMP = 2000.0


def planted(points: DataFrame, n: int, ids, amp: float = AMP) -> DataFrame:
    """(query_id, q): windows of the data, scaled and shifted; from id 50 on with a ripple.

    Query i looks at series number i mod S (by id) from (37 i) mod (len - n + 1);
    series shorter than n are left out.
    """
    spark = points.sparkSession
    lens = points.groupBy("series_id").agg(F.count(F.lit(1)).alias("len")).filter(F.col("len") >= n)
    nth = lens.withColumn("ordinal", F.row_number().over(W.orderBy("series_id")) - 1).withColumn("many", F.count(F.lit(1)).over(W.partitionBy(F.lit(1))))
    i = spark.createDataFrame([(int(k),) for k in ids], "i int")
    at = i.join(F.broadcast(nth), F.col("i") % F.col("many") == F.col("ordinal"))  # one row per series
    at = at.select("i", "series_id", ((F.col("i") * 37) % (F.col("len") - n + 1)).alias("start"))
    rows = points.join(F.broadcast(at), "series_id").filter(F.col("pos").between(F.col("start"), F.col("start") + n - 1))
    a = F.element_at(F.array(*map(F.lit, SCALES)), F.col("i") % 4 + 1)
    b = (F.col("i") % 7 - 3) * 1000.0
    j = F.col("pos") - F.col("start")
    ripple = F.when(F.col("i") >= 50, ((j * 31 + F.col("i") * 17) % 11 - 5) * F.lit(amp)).otherwise(F.lit(0.0))
    rows = rows.select("i", j.alias("j"), (a * F.col("value") + b + ripple).alias("u"))
    return rows.groupBy(F.col("i").alias("query_id")).agg(F.array_sort(F.collect_list(F.struct("j", "u"))).alias("x")).select("query_id", F.transform("x", lambda e: e["u"]).alias("q"))


def fig1(spark) -> DataFrame:
    """The three small sequences of the motivating example."""
    a = [5.0, 10.0, 6.0, 12.0, 4.0]
    return spark.createDataFrame([("A", a), ("B", [2 * x for x in a]), ("C", [x + 20 for x in a])], "name string, v array<double>")
