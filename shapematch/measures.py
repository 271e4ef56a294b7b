"""What the experiments report: pages, visits, screens, boxes, overlap, recall, CPU time."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index_pack import Index
from .windows import CHUNK


def scan_pages(points: DataFrame) -> DataFrame:
    """Pages of 4 KB that hold all values once."""
    return points.agg(F.ceil(F.count(F.lit(1)) / F.lit(float(CHUNK))).cast("bigint").alias("pages"))


def page_counts(seen: DataFrame, found: DataFrame) -> DataFrame:
    """(query_id, index_pages, data_pages): nodes read, and pages fetched to verify.

    A node's box stands in its parent's page, so that a node is read only if it is crossed; the root always is.
    """
    nodes = seen.groupBy("query_id").agg(F.greatest(F.lit(1), F.count_if("crossed")).cast("bigint").alias("index_pages"))
    pages = found.select("query_id", "series_id", F.expr(f"pos div {CHUNK}").alias("page")).distinct().groupBy("query_id").agg(F.count(F.lit(1)).alias("data_pages"))
    return nodes.join(pages, "query_id", "left").select("query_id", "index_pages", F.coalesce("data_pages", F.lit(0)).cast("bigint").alias("data_pages"))


def index_bytes(index: Index) -> DataFrame:
    """One row: windows, bytes of values, of features with places, and of boxes, all in the blocks."""
    n = lambda c: F.sum(F.octet_length(c).cast("bigint"))
    return index.blocks.agg(F.sum(F.col("windows").cast("bigint")).alias("windows"), n("vals").alias("value_bytes"), (n("feats") + n("places")).alias("entry_bytes"), n("boxes").alias("box_bytes"))


def visited_by_level(seen: DataFrame, index: Index) -> DataFrame:
    """(level, nodes, looked_at, crossed) summed over queries."""
    all_of = index.nodes.groupBy("level").agg(F.count(F.lit(1)).alias("nodes"))
    got = seen.groupBy("level").agg(F.count(F.lit(1)).alias("looked_at"), F.count_if("crossed").alias("crossed"))
    return all_of.join(got, "level", "left").select("level", "nodes", F.coalesce("looked_at", F.lit(0)).alias("looked_at"), F.coalesce("crossed", F.lit(0)).alias("crossed"))


def sphere_outcomes(seen: DataFrame) -> DataFrame:
    """(level, rejected, accepted, undecided, wasted): wasted screens are those that leave the box test to do."""
    per = [F.count_if(F.col("screen") == s).alias(name) for s, name in (("reject", "rejected"), ("accept", "accepted"), ("test", "undecided"))]
    return seen.groupBy("level").agg(*per).withColumn("wasted", F.col("undecided"))


def box_shape(index: Index) -> DataFrame:
    """(level, nodes, elongation, diagonal, volume_root): long diagonals in small volumes make spheres loose."""
    sides = [F.col(f"hi{i}") - F.col(f"lo{i}") for i in range(1, index.k + 1)]
    diagonal = F.sqrt(sum((s * s for s in sides), F.lit(0.0)))
    volume = F.exp(sum((F.ln(F.greatest(s, F.lit(1e-300))) for s in sides), F.lit(0.0)) / index.k)
    longest, shortest = (F.greatest(*sides), F.least(*sides)) if len(sides) > 1 else (sides[0], sides[0])
    return index.nodes.groupBy("level").agg(
        F.count(F.lit(1)).alias("nodes"), F.avg(F.try_divide(longest, shortest)).alias("elongation"), F.avg(diagonal).alias("diagonal"), F.avg(volume).alias("volume_root")
    )


def sibling_overlap(index: Index) -> DataFrame:
    """(level, pairs, overlapping): siblings under one parent, at most M of them, whose boxes meet."""
    sides = [f"{x}{i}" for x in ("lo", "hi") for i in range(1, index.k + 1)]
    below = index.nodes.filter("parent_id is not null").select("level", "parent_id", *sides)

    def count(batches):
        held = None
        for batch in [*batches, None]:
            tab = held if batch is None else pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
            if tab is None or not tab.num_rows:
                continue
            level, up = (tab.column(c).to_numpy() for c in ("level", "parent_id"))
            first = np.flatnonzero(np.append(True, (level[1:] != level[:-1]) | (up[1:] != up[:-1])))
            end = tab.num_rows if batch is None else int(first[-1])  # siblings of the last may follow
            first = np.append(first[first < end], end)
            box = np.column_stack([tab.column(c).to_numpy() for c in sides]).reshape(tab.num_rows, 2, -1)
            many = np.diff(first)
            for size in np.unique(many):
                at = first[:-1][many == size]
                x = box[at[:, None] + np.arange(size)]
                i, j = np.triu_indices(size, 1)
                meet = (x[:, i, 0] <= x[:, j, 1]).all(axis=2) & (x[:, j, 0] <= x[:, i, 1]).all(axis=2)
                cols = [level[at], np.full(len(at), len(i)), meet.sum(axis=1)]
                yield pa.RecordBatch.from_arrays([pa.array(c.astype(t)) for c, t in zip(cols, (np.int32, np.int64, np.int64), strict=True)], ["level", "pairs", "overlapping"])
            held = tab.slice(end) if batch is not None else None

    together = below.repartition("level", "parent_id").sortWithinPartitions("level", "parent_id")
    pairs = together.mapInArrow(count, "level int, pairs bigint, overlapping bigint").filter("pairs > 0")
    return pairs.groupBy("level").agg(F.sum("pairs").alias("pairs"), F.sum("overlapping").alias("overlapping"))


def recall_precision(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: matches, lost and false ones."""
    key = ["query_id", "series_id", "pos"]
    both = truth.select(*key, F.lit(1).alias("t")).join(found.select(*key, F.lit(1).alias("f")), key, "full")
    return both.agg(F.count_if(F.col("t").isNotNull()).alias("matches"), F.count_if(F.col("f").isNull()).alias("lost"), F.count_if(F.col("t").isNull()).alias("false"))


def timed(df: DataFrame) -> tuple[float, float, int]:
    """(CPU seconds of executors if Spark tells, wall seconds, rows) of one run."""
    sc = df.sparkSession.sparkContext
    group = f"timed-{time.time_ns()}"
    sc.setJobGroup(group, "timed")
    begin = time.time()
    rows = df.count()
    wall = time.time() - begin
    store, cpu = sc._jsc.sc().statusStore(), 0.0
    for job in sc.statusTracker().getJobIdsForGroup(group):
        info = sc.statusTracker().getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                cpu += store.lastStageAttempt(stage).executorCpuTime() / 1e9
            except Exception:  # noqa: BLE001 - a stage that never ran has no attempt
                continue
    sc.setLocalProperty("spark.jobGroup.id", None)
    return cpu, wall, rows
