"""Streams of points: windows as they complete, standing queries, and index upkeep."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from .. import geometry as G
from ..search import _centred


def stream_points(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Parquet files of events as a stream of (series_id, ts, event_id, value); zone-less times are taken as UTC."""
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.select(F.col("user_id").alias("series_id"), F.col("ts").cast("timestamp").alias("ts"), "event_id", "value")


def deduplicated(points: DataFrame, delay: str) -> DataFrame:
    return points.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def regularised(points: DataFrame, delay: str, size: str, slide: str | None = None) -> DataFrame:
    """Sums per series and window; late points within the delay are counted."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return points.withWatermark("ts", delay).groupBy("series_id", w).agg(F.sum("value").alias("value"), F.count(F.lit(1)).alias("n"))


def sessions(points: DataFrame, delay: str, gap: str) -> DataFrame:
    return points.withWatermark("ts", delay).groupBy("series_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))


def window_cutter(points: DataFrame, n: int, delay: str) -> DataFrame:
    """(series_id, pos, v): each window of n values once it is complete.

    Points wait until the watermark has passed them, in order of time; the
    state of a series is what waits, and its last n - 1 values.
    """
    out = T.StructType([T.StructField("series_id", T.LongType()), T.StructField("pos", T.LongType()), T.StructField("v", T.ArrayType(T.DoubleType()))])
    state = T.StructType(
        [T.StructField("seen", T.LongType()), T.StructField("tail", T.ArrayType(T.DoubleType())), T.StructField("at", T.ArrayType(T.LongType())), T.StructField("id", T.ArrayType(T.LongType())), T.StructField("value", T.ArrayType(T.DoubleType()))]
    )

    def cut(key, frames: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        seen, tail, at, ids, values = held.get if held.exists else (0, [], [], [], [])
        wait = list(zip(at, ids, values, strict=True))
        for f in frames:
            wait += zip((f["ts"].astype("datetime64[us]").astype("int64")).tolist(), f["event_id"].tolist(), f["value"].tolist(), strict=True)
        wait.sort()
        mark = held.getCurrentWatermarkMs() * 1000
        ready = [w for w in wait if w[0] <= mark]
        wait = wait[len(ready) :]
        run = list(tail) + [w[2] for w in ready]
        rows = [(key[0], seen - len(tail) + i, run[i : i + n]) for i in range(len(run) - n + 1)]
        seen += len(ready)
        tail = run[max(0, len(run) - n + 1) :] if n > 1 else []
        held.update((seen, tail, [w[0] for w in wait], [w[1] for w in wait], [w[2] for w in wait]))
        if wait:
            held.setTimeoutTimestamp(max(wait[0][0] // 1000 + 1, held.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(rows, columns=["series_id", "pos", "v"])

    marked = points.withWatermark("ts", delay)
    return marked.groupBy("series_id").applyInPandasWithState(cut, out, state, "append", GroupStateTimeout.EventTimeTimeout)


def standing_queries(windows: DataFrame, queries: DataFrame) -> DataFrame:
    """Each new window against all registered queries (query_id, q, eps), a set of stated size."""
    q = _centred(queries).select("query_id", "q", "eps")
    rows = windows.join(F.broadcast(q), F.size("v") == F.size("q")).withColumn("fit", G.fit("q", "v"))
    return rows.filter(F.col("fit.dist") <= F.col("eps") + G.tolerance("v")).select("query_id", "series_id", "pos", "fit.a", "fit.b", "fit.dist")


def joined_within(left: DataFrame, right: DataFrame, keys: list[str], delay: str, within: str) -> DataFrame:
    """Stream with stream: rows of equal keys whose ``ts`` lies no more than ``within`` after that of the right (``asked_ts``).

    Watermarks on both sides and the bound on the times let Spark drop old state.
    """
    a = left.withWatermark("ts", delay).alias("a")
    b = right.withColumnRenamed("ts", "asked_ts").withWatermark("asked_ts", delay).alias("b")
    same = F.lit(True)
    for k in keys:
        same = same & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    near = F.expr(f"a.ts >= b.asked_ts AND a.ts <= b.asked_ts + interval {within}")
    return a.join(b, same & near).select("a.*", *[F.col(f"b.{c}").alias(c) for c in right.columns if c not in (*keys, "ts")], "asked_ts")


def maintain_index(points: DataFrame, path: str, checkpoint: str):
    """Appends arriving points to the delta folder, once per batch: a batch that runs again overwrites itself."""

    def put(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/delta/batch={epoch}")

    return points.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
