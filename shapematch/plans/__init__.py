"""How plans are cut, and when a side is small enough to broadcast."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

BROADCAST_BYTES = 32 << 20


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder, which all executors share; only a local session without one gets a private one."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a shared folder")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoints-"))
    return sc._jsc.sc().getCheckpointDir().get()


def settle(df: DataFrame) -> DataFrame:
    """Compute once into the shared folder; later reads survive lost executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def lean(df: DataFrame, keep=settle) -> DataFrame:
    """``keep(df)``, and the shuffle files of ``df`` go at once, where Spark can do so, and not when the driver collects its garbage."""
    conf, name = df.sparkSession.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = conf.get(name, None)
    conf.set(name, "true")
    try:
        return keep(df)
    finally:
        conf.unset(name) if before is None else conf.set(name, before)


def stored(df: DataFrame) -> DataFrame:
    """The same for wide rows: a compressed table in the shared folder."""
    folder = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(folder)
    return df.sparkSession.read.schema(df.schema).parquet(folder)


def _bytes(column, kind: T.DataType):
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.coalesce(F.octet_length(column), F.lit(0)) + 8
    if isinstance(kind, T.ArrayType):
        return F.coalesce(F.size(column) * 8, F.lit(0)) + 8
    return F.lit(8)


def size_of(df: DataFrame) -> int:
    """About how many bytes the values of a frame (numbers, strings and arrays of numbers) take."""
    row = sum((_bytes(F.col(f"`{f.name}`"), f.dataType) for f in df.schema.fields), F.lit(8))
    return df.agg(F.coalesce(F.sum(row.cast("bigint")), F.lit(0))).first()[0]


def small(df: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """Broadcast if its bytes are counted and few, else as it is; the frame should be settled."""
    return F.broadcast(df) if size_of(df) <= most else df
