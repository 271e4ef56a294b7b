"""Reading points and writing indexes and matches."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..index_pack import Index, build_tree

POINTS = "series_id BIGINT, pos INT, value DOUBLE"


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = POINTS, **options) -> DataFrame:
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def write_matches(matches: DataFrame, path: str, fmt: str = "parquet") -> None:
    matches.write.mode("overwrite").format(fmt).save(path)


def write_index(index: Index, path: str, tree: bool = True) -> None:
    """Blocks, chunks, points and the constants of the index; with ``tree`` also nodes, and leaf entries by part."""
    if tree:
        index.nodes.write.mode("overwrite").parquet(f"{path}/nodes")
        index.leaf_entries.sortWithinPartitions("leaf_id").write.mode("overwrite").partitionBy("part_id").parquet(f"{path}/leaf_entries")
    if index.blocks is not None:
        index.blocks.write.mode("overwrite").parquet(f"{path}/blocks")
    index.chunks.write.mode("overwrite").parquet(f"{path}/chunks")
    index.points.select("series_id", "pos", "value").write.mode("overwrite").parquet(f"{path}/points")
    meta = {"n": index.n, "c": index.c, "reduce": index.reduce, "k": index.k, "top": index.top if tree else None, "blocks": index.blocks is not None}
    index.chunks.sparkSession.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def read_index(spark: SparkSession, path: str) -> Index:
    meta = json.loads(spark.read.parquet(f"{path}/meta").first()["meta"])
    read = lambda p: spark.read.parquet(f"{path}/{p}")
    top, blocks = meta.pop("top"), read("blocks") if meta.pop("blocks") else None
    chunks, points = read("chunks"), read("points")

    def tree():
        if top is None:
            return build_tree(points, meta["n"], meta["c"], meta["reduce"])
        return top, read("nodes"), read("leaf_entries")

    return Index(**meta, chunks=chunks, points=points, make=tree, blocks=blocks)


def roundtrip(df: DataFrame, fmt: str) -> DataFrame:
    """Written to the shared folder and read again with the same schema."""
    spark = df.sparkSession
    path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/roundtrip-{uuid.uuid4().hex}"
    df.write.format(fmt).save(path)
    return spark.read.schema(df.schema).format(fmt).load(path).select(*[F.col(c) for c in df.columns])
