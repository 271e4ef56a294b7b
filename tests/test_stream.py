from paths import SF
from pyspark.sql import functions as F

from shapematch import series, windows
from shapematch.streaming import points as S


def test_stream_cuts_the_same_windows(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("day", F.to_date("ts"))
    e.repartition(1, "day").sortWithinPartitions("ts").write.partitionBy("day").parquet(str(tmp_path / "in"))
    last = e.agg(F.max("event_id")).first()[0]
    # A late-coming bell moves the watermark past everything.
    bell = e.limit(1).withColumns({"user_id": F.lit(-1).cast("bigint"), "event_id": F.lit(last + 1), "ts": F.col("ts") + F.expr("interval 400 days")})
    bell.withColumn("day", F.lit("2030-01-01").cast("date")).write.mode("append").partitionBy("day").parquet(str(tmp_path / "in"))
    raw = spark.readStream.schema(e.drop("day").schema).parquet(str(tmp_path / "in"))
    pts = raw.select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "event_id", "value")
    q = S.window_cutter(pts, 16, "1 hour").writeStream.format("memory").queryName("cut").outputMode("append")
    q = q.option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r.series_id, r.pos): list(r.v) for r in spark.sql("select * from cut where series_id >= 0").collect()}
    want = {(r.series_id, r.pos): list(r.v) for r in windows.extract_windows(series.event_user(spark, SF), 16).collect()}
    assert got == want


def test_stream_joins_stream_within_a_bound(spark, tmp_path):
    """Points and questions, each a stream: who was asked within the last hour."""
    e = spark.read.parquet(f"{SF}/events.parquet").select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "event_id")
    e.write.parquet(str(tmp_path / "p"))
    e.filter("event_id % 5 = 0").select("series_id", "ts", F.col("event_id").alias("asked")).write.parquet(str(tmp_path / "q"))
    read = lambda x, df: spark.readStream.schema(df).parquet(str(tmp_path / x))
    points, asked = read("p", e.schema), read("q", spark.read.parquet(str(tmp_path / "q")).schema)
    q = S.joined_within(points, asked, ["series_id"], "60 days", "1 hour").writeStream.format("memory").queryName("joined").outputMode("append")
    q = q.option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = sorted((r.event_id, r.asked) for r in spark.sql("select * from joined").collect())
    rows = [(r.series_id, r.ts, r.event_id) for r in e.collect()]
    want = sorted((x[2], y[2]) for x in rows for y in rows if y[2] % 5 == 0 and x[0] == y[0] and 0 <= (x[1] - y[1]).total_seconds() <= 3600)
    assert want and got == want
