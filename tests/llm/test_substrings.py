"""Substring removal: rows without an id of their own, and colliding hashes."""

import collections
import random

from pyspark.sql import functions as F

from shapematch.llm import debruijn

RNG = random.Random(31)
VOCAB = ["".join(RNG.choice("abcdefgh") for _ in range(4)) for _ in range(300)]


def prose(n):
    return [RNG.choice(VOCAB) for _ in range(n)]


def brute(texts):
    many = collections.Counter(tuple(w[j : j + 35]) for w in texts for j in range(len(w) - 34))
    gone = [{j + k for j in range(len(w) - 34) if many[tuple(w[j : j + 35])] > 1 for k in range(35)} for w in texts]
    return sorted((len(w), len(g), " ".join(x for j, x in enumerate(w) if j not in g)) for w, g in zip(texts, gone, strict=True))


def test_rows_that_share_an_id_or_have_none(spark):
    """Texts of one length, some with fewer words; all without an id, then all with the same."""
    part = prose(60)
    texts = [prose(100), prose(40) + part, part + prose(40), ["x" * 499], ["y" * 49] * 10]
    assert {len(" ".join(w)) for w in texts} == {499}
    for doc_id in (None, 7):
        df = spark.createDataFrame([(doc_id, " ".join(w)) for w in texts], "doc_id bigint, text string")
        got = sorted((r.n_words, r.n_removed, r.kept) for r in debruijn.remove_repeats(df).collect())
        assert got == brute(texts)


def test_paths_whose_first_hash_collides(spark, monkeypatch):
    part = prose(50)
    texts = [prose(80) + part + prose(30), prose(20) + part, part[:40] + prose(60)]
    compact = debruijn.compact
    monkeypatch.setattr(debruijn, "compact", lambda *a: compact(*a).withColumn("path", F.lit(1).cast("bigint")))
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id bigint, text string")
    got = sorted((r.n_words, r.n_removed, r.kept) for r in debruijn.remove_repeats(df).collect())
    assert got == brute(texts)
