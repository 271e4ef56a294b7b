"""Pieces that several training-data operators share."""

from __future__ import annotations

import hashlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

# What separates words, and what a word is, in Java's regular expressions.
SPACE_CLASS = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

# A table is broadcast only when its values are known to have no more bytes than this.
BROADCAST_BYTES = 16 << 20


def shared(spark: SparkSession) -> None:
    """Make sure that checkpoints have a place.

    On a cluster the session names a folder that all machines share; a private
    one is made only when the session has none, as in local tests.
    """
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if not named:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        named = tempfile.mkdtemp(prefix="checkpoints-")
    sc.setCheckpointDir(named)


def settle(df: DataFrame) -> DataFrame:
    """Compute once, into the shared folder; later reads survive lost executors."""
    shared(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """The same for rows with long texts: a compressed table in the shared folder."""
    shared(df.sparkSession)
    folder = f"{df.sparkSession.sparkContext._jsc.sc().getCheckpointDir().get()}/table-{uuid.uuid4().hex}"
    df.write.parquet(folder)
    return df.sparkSession.read.schema(df.schema).parquet(folder)


def _bytes(column, kind: T.DataType):
    """About how many bytes a value takes: eight for numbers, the length for strings, the sum for nested ones."""
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.coalesce(F.octet_length(column), F.lit(0)) + 8
    if isinstance(kind, T.ArrayType):
        if isinstance(kind.elementType, (T.StringType, T.BinaryType)):
            return F.coalesce(F.octet_length(F.array_join(column.cast("array<string>"), "")) + 8 * F.size(column), F.lit(0)) + 8
        width = 8 * len(kind.elementType.fields) if isinstance(kind.elementType, T.StructType) else 8
        return F.coalesce(F.size(column) * width, F.lit(0)) + 8
    if isinstance(kind, T.StructType):
        return sum((_bytes(column[f.name], f.dataType) for f in kind.fields), F.lit(8))
    return F.lit(8)


def size_of(df: DataFrame) -> int:
    """About how many bytes the values of a frame take."""
    row = sum((_bytes(F.col(f"`{f.name}`"), f.dataType) for f in df.schema.fields), F.lit(8))
    return df.agg(F.coalesce(F.sum(row.cast("bigint")), F.lit(0))).first()[0]


def small(df: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast side if its bytes are counted and few, else the frame as it is.

    The frame should be settled, as it is counted here and read again later.
    """
    return F.broadcast(df) if size_of(df) <= most else df


def fixed_numbers(name: str, many: int, bits: int) -> list[int]:
    """The same numbers in every run: a hash of the name and of the place."""
    return [int.from_bytes(hashlib.blake2b(f"{name} {i}".encode(), digest_size=8).digest(), "little") >> (64 - bits) for i in range(many)]


def wide_id(one: str, two: str):
    """Two hashes as 16 bytes."""
    return F.unhex(F.concat(*[F.lpad(F.hex(c), 16, "0") for c in (one, two)]))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tag(column: str):
    """A never-null key for a nullable string: null and the empty string stay apart."""
    return F.when(F.col(column).isNull(), F.lit("~")).otherwise(F.concat(F.lit("="), F.col(column).cast("string")))
