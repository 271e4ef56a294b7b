"""Token counts kept as rollups that deltas maintain.

A ledger is a folder with a log of numbered records and the tables they name.
A batch writes signed entries: an insert adds a document's counts, a delete
takes away what the ledger holds of it, and a revision does both.  With the
entries it writes their sums by source, language and tokenizer version.  Totals
are the sums of these small rollups over committed batches; no document is read
again.  A batch is committed when its record takes the next free number, which
only one writer can: one that comes too late works out its entries anew from
what is held by then.  Committing the same id again changes nothing, and a failed
attempt leaves nothing that is read.  ``compact`` puts what is held into one
table, so that later commits need not read all entries since the beginning.

The file system must be able to rename a file only if the new name is free, as
HDFS and local disks can; an object store needs a committer that can.

Cases: a null or empty text counts as zero tokens in one document; null source
or language is a group of its own; a document inserted twice is a revision,
and of repeated rows in a batch one (the largest by text) counts; deleting an
unknown document changes nothing; rows with null doc_id are left out; an empty
batch commits and adds nothing; other columns are not looked at.
"""

from __future__ import annotations

import json
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import WORD, shared, table

ENTRY = "doc_id bigint, source string, lang string, version string, docs bigint, tokens bigint"
ROLLUP = "source string, lang string, version string, docs bigint, tokens bigint"


def _text() -> Column:
    return F.coalesce(F.col("text").cast("string"), F.lit(""))


# Tokenizer versions: how each counts the tokens of a text.
COUNTERS = {
    "words-1": lambda: F.regexp_count(_text(), F.lit(WORD)),
    "word-pieces-1": lambda: F.regexp_count(_text(), F.lit(r"[A-Za-z]{1,4}|[0-9]|[^A-Za-z0-9\x20\x09-\x0D]")),
    "bytes-1": lambda: F.octet_length(_text()),
}


def _sums(rows: DataFrame) -> DataFrame:
    return rows.groupBy("source", "lang", "version").agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))


class Ledger:
    """``path`` must be a folder that all executors share."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")
        self.jvm = spark._jvm

    def _fs(self, path: str):
        p = self.jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def log(self) -> list[dict]:
        """The committed records (batch, folder, whole) in order; ``whole`` marks a table of all that is held."""
        fs, p = self._fs(f"{self.path}/log")
        names = sorted(x.getPath().getName() for x in fs.listStatus(p)) if fs.exists(p) else []
        out = []
        for name in names:
            if name[:1] in "._":
                continue
            stream = fs.open(self.jvm.org.apache.hadoop.fs.Path(f"{self.path}/log/{name}"))
            try:
                out.append(json.loads(self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")))
            finally:
                stream.close()
        return out

    def _claim(self, number: int, record: dict) -> bool:
        """Whether this record got the number; of several writers one does."""
        fs, draft = self._fs(f"{self.path}/drafts/{uuid.uuid4().hex}.json")
        stream = fs.create(draft, True)
        try:
            stream.write(bytearray(json.dumps(record).encode()))
        finally:
            stream.close()
        hadoop = self.jvm.org.apache.hadoop.fs
        target = hadoop.Path(f"{self.path}/log/{number:012d}")
        fs.mkdirs(target.getParent())
        context = hadoop.FileContext.getFileContext(draft.toUri(), self.spark._jsc.hadoopConfiguration())
        none = self.spark.sparkContext._gateway.new_array(getattr(hadoop, "Options$Rename"), 0)  # the new name must be free
        try:
            context.rename(draft, target, none)
            return True
        except Py4JJavaError as e:
            if "FileAlreadyExists" not in str(e.java_exception):
                raise
            fs.delete(draft, False)
            return False

    def batches(self) -> list[str]:
        return [r["batch"] for r in self.log() if r["batch"] is not None]

    def _read(self, part: str, shape: str, log: list[dict] | None = None) -> DataFrame:
        """A table of all records since the last whole one."""
        log = self.log() if log is None else log
        last = max([i for i, r in enumerate(log) if r["whole"]], default=0)
        paths = [f"{self.path}/{r['folder']}/{part}" for r in log[last:]]
        if not paths:
            return self.spark.createDataFrame([], shape)
        return self.spark.read.schema(shape).parquet(*paths)

    def entries(self) -> DataFrame:
        return self._read("entries", ENTRY)

    def totals(self) -> DataFrame:
        """(source, lang, version, docs, tokens) of all committed batches; groups at zero are left out."""
        return _sums(self._read("rollup", ROLLUP)).filter("docs <> 0 or tokens <> 0")

    def held(self, log: list[dict] | None = None) -> DataFrame:
        """What the ledger holds of each document and version."""
        per = self._read("entries", ENTRY, log).groupBy("doc_id", "source", "lang", "version").agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))
        return per.filter("docs <> 0 or tokens <> 0")

    def _write(self, rows: DataFrame) -> str:
        folder = f"data/{uuid.uuid4().hex}"
        rows.write.parquet(f"{self.path}/{folder}/entries")
        _sums(self.spark.read.schema(ENTRY).parquet(f"{self.path}/{folder}/entries")).write.parquet(f"{self.path}/{folder}/rollup")
        return folder

    def compact(self) -> bool:
        """One table of what is held; False if a batch came in between, which changes nothing."""
        log = self.log()
        return self._claim(len(log), {"batch": None, "folder": self._write(self.held(log).select(*T._parse_datatype_string(ENTRY).names)), "whole": True})

    def commit(self, batch: str, put: DataFrame | None = None, drop: DataFrame | None = None, versions: dict | None = None) -> bool:
        """Inserts or revises the rows of ``put`` and deletes the ids of ``drop``; False if already done.

        ``versions`` are the counters to apply; a revision replaces what is
        held of these versions, a delete takes all.
        """
        while True:
            log = self.log()
            if any(r["batch"] == batch for r in log):
                return False
            folder = self._write(self._signed(log, put, drop, COUNTERS if versions is None else versions))
            if self._claim(len(log), {"batch": batch, "folder": folder, "whole": False}):
                return True
            fs, late = self._fs(f"{self.path}/{folder}")
            fs.delete(late, True)

    def _signed(self, log: list[dict], put: DataFrame | None, drop: DataFrame | None, counters: dict) -> DataFrame:
        """The entries of a batch after the records of ``log``."""
        signed = []
        held = self.held(log) if log else None
        if put is not None:
            put = put.filter("doc_id is not null").groupBy(F.col("doc_id").cast("bigint").alias("doc_id")).agg(F.max(F.struct("text", "source", "lang")).alias("x"))
            put = put.select("doc_id", F.col("x.source").alias("source"), F.col("x.lang").alias("lang"), F.col("x.text").alias("text"))
            counts = F.array(*[F.struct(F.lit(k).alias("version"), f().cast("bigint").alias("tokens")) for k, f in counters.items()])
            new = put.select("doc_id", "source", "lang", F.explode(counts).alias("c"))
            signed.append(new.select("doc_id", "source", "lang", "c.version", F.lit(1).cast("bigint").alias("docs"), "c.tokens"))
            if held is not None:
                old = held.filter(F.col("version").isin(*counters)).join(put.select("doc_id"), "doc_id", "left_semi")
                signed.append(old.withColumns({"docs": -F.col("docs"), "tokens": -F.col("tokens")}))
        if drop is not None and held is not None:
            gone = drop.select(F.col("doc_id").cast("bigint").alias("doc_id")).distinct()
            if put is not None:
                gone = gone.join(put.select("doc_id"), "doc_id", "left_anti")
            old = held.join(gone, "doc_id", "left_semi")
            signed.append(old.withColumns({"docs": -F.col("docs"), "tokens": -F.col("tokens")}))
        rows = self.spark.createDataFrame([], T._parse_datatype_string(ENTRY))
        for x in signed:
            rows = rows.unionByName(x.select(*rows.columns))
        return rows


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals after an insert of all documents, a revision, a delete, and each batch once more.

    Revised documents count their text twice over with a line break between;
    documents in a language change are moved from source to source.
    """
    shared(spark)
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    ledger = Ledger(spark, f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/ledger-{uuid.uuid4().hex}")
    revised = docs.filter("doc_id % 11 = 0").withColumns({"text": F.concat_ws("\n", "text", "text"), "source": F.concat(F.lit("revised-"), "source")})
    gone = docs.filter("doc_id % 7 = 0").select("doc_id")
    for _ in range(2):
        ledger.commit("0001-insert", put=docs)
        ledger.commit("0002-revise", put=revised)
        ledger.commit("0003-delete", drop=gone)
    return ledger.totals()


QUERIES = {"op7_token_counts": op7_token_counts}
ORACLES = {
    "op7_token_counts": r"""WITH d AS (SELECT doc_id, lang, CASE WHEN doc_id % 11 = 0 THEN 'revised-' || source ELSE source END AS source,
  CASE WHEN doc_id % 11 = 0 THEN coalesce(text || chr(10) || text, '') ELSE coalesce(text, '') END AS text FROM documents WHERE doc_id % 7 <> 0),
c AS (SELECT source, lang, 'words-1' AS version, len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) AS n FROM d
  UNION ALL SELECT source, lang, 'word-pieces-1', len(regexp_extract_all(text, '[A-Za-z]{1,4}|[0-9]|[^A-Za-z0-9\x20\x09-\x0D]')) FROM d
  UNION ALL SELECT source, lang, 'bytes-1', strlen(text) FROM d)
SELECT source, lang, version, count(*)::BIGINT AS docs, sum(n)::BIGINT AS tokens FROM c GROUP BY ALL"""
}
