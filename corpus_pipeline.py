"""Five stages that turn documents into training tokens, in order.

Cases, for every stage: an empty table gives an empty result; rows with a null
doc_id, language or source are documents like others (the near-duplicate stage
keeps all without an id); columns beyond those of documents pass through all
stages but the last, whatever their names; texts may be of any length.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shapematch.llm import bpe, lines, mixing, ngram_join, rules
from shapematch.llm.common import shared, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the learned limits reject go.

    Null and empty texts have no words and go; repeated rows share a verdict.
    """
    return rules.filter_documents(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal and nearly equal lines the first stays; documents left without words go.

    Null and empty texts lose nothing and stay; rows equal in id and text are one document; ties go to the smallest id, text and place.
    """
    return lines.dedup_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one with the smallest id stays.

    Null and empty texts link with nothing and stay; rows that share an id are one document.
    """
    return ngram_join.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources are taken by weight, block by block; a document can come up to three times.

    Documents without words are never taken; a null source is one source, the last; reruns agree.
    """
    return mixing.mix_documents(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, n_tokens and token_ids of every document of the mix.

    Null and empty texts give no tokens; repeated rows repeat.
    """
    out = bpe.encode_documents(docs)
    return out.select("doc_id", "lang", "source", F.size("token_ids").cast("bigint").alias("n_tokens"), "token_ids")


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("mix_sources", mix_sources),
    ("encode", encode),
]

# The mix and the tokenizer are beyond SQL; a test holds the rows against brute force of the first three stages,
# the mix run on its own, and the plain encoder.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies all stages; what lies between them is written to the shared folder and read again, so that a lost executor costs one stage at most."""
    shared(spark)
    folder = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs.write.parquet(f"{folder}/{i}-{name}")
            docs = spark.read.parquet(f"{folder}/{i}-{name}")
    return docs
