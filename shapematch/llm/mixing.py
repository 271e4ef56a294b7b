"""Mixing sources to target weights.

The words of each source are packed, document after document, into blocks of
``block`` words.  The output is a row of shards with ``slots`` block places
each.  A shard gives every source the whole part of its expected count and
draws the rest from a multinomial distribution over the fractional parts, so
that small mixes come near their targets too.  The j-th place of a source maps
to block ``j`` of a pseudorandom permutation of its blocks; a new permutation
starts each time all are used.  A place beyond the third round stays empty, so
no document is taken more than three times.  All randomness is hashed from a
seed, the shard and the place: reruns and lost executors change nothing.

Cumulative sums over a source go through buckets of documents, so one source
may hold any share of the rows.  Only DataFrame expressions are used.

Cases: null and empty texts have size 0, target of their source and nothing
taken; a null source is one source, sorted last; repeated rows (also of one
doc_id) are documents of their own to the packing; an empty table gives an
empty result; other columns pass through ``mix_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import WORD, settle, small, table, tag

BLOCK = 64
SLOTS = 1024
BUCKETS = 1024
MOST = 3
SEED = "mix-1"


def uniform(*parts) -> Column:
    """A number in [0, 1) hashed from the parts: 48 bits of an MD5."""
    text = F.concat_ws("/", F.lit(SEED), *[p if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("double") / F.lit(float(1 << 48))


def sizes(docs: DataFrame, *more: Column) -> DataFrame:
    """doc_id, size, source key, a hash of the text, and a bucket within the source."""
    return docs.select(
        *more,
        "doc_id",
        "source",
        tag("source").alias("key"),
        F.regexp_count(F.coalesce(F.col("text").cast("string"), F.lit("")), F.lit(WORD)).cast("bigint").alias("size"),
        F.xxhash64(F.col("text").cast("string")).alias("mark"),
    ).withColumn("bucket", F.pmod(F.xxhash64("doc_id", "mark"), F.lit(BUCKETS)).cast("int"))


def targets(sized: DataFrame, most: int = MOST) -> DataFrame:
    """Per source: its size and target.

    Weights share the total size.  Sorted by capacity over weight, the sources
    held at their cap come first; the level of the others is what the capped
    ones leave over, shared by weight.
    """
    per = sized.groupBy("key", "source").agg(F.sum("size").alias("source_size"))
    order = W.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("weight", ((F.row_number().over(order) - 1) % 3 + 1).cast("bigint"))
    per = per.withColumn("cap", F.col("source_size") * most)
    by_room = W.orderBy(F.col("cap") / F.col("weight"), "key")
    before = by_room.rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy(F.lit(1))
    per = per.withColumns(
        {
            "total": F.sum("source_size").over(whole),
            "cap_before": F.coalesce(F.sum("cap").over(before), F.lit(0)),
            "weight_left": F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)),
        }
    )
    # The level that holds if exactly the sources before this one are capped.
    per = per.withColumn("level", (F.col("total") - F.col("cap_before")) / F.col("weight_left").cast("double"))
    capped = F.col("cap") < F.col("level") * F.col("weight")
    level = F.min(F.when(~capped, F.struct(F.col("cap") / F.col("weight"), "key", "level"))).over(whole)["level"]
    per = per.withColumn("share", F.coalesce(level, F.lit(0.0)) * F.col("weight"))
    return per.select(
        "key", "source", "source_size", "total", F.least(F.col("cap").cast("double"), F.col("share")).alias("target")
    )


def pack(sized: DataFrame) -> DataFrame:
    """For each document with words: where its words begin in its source."""
    held = sized.filter("size > 0")
    buckets = held.groupBy("key", "bucket").agg(F.sum("size").alias("words"))
    w = W.partitionBy("key").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)
    starts = buckets.withColumn("base", F.coalesce(F.sum("words").over(w), F.lit(0))).drop("words")
    within = W.partitionBy("key", "bucket").orderBy("doc_id", "size", "mark").rowsBetween(W.unboundedPreceding, -1)
    return (
        held.withColumn("inner", F.coalesce(F.sum("size").over(within), F.lit(0)))
        .join(small(settle(starts)), ["key", "bucket"])
        .withColumn("first", F.col("base") + F.col("inner"))
        .drop("base", "inner", "bucket", "mark")
    )


def draw(goals: DataFrame, block: int = BLOCK, slots: int = SLOTS) -> DataFrame:
    """(shard, place, key): which source each place of the output takes.

    One window per shard orders the places and the sources' ranges together,
    and each place takes the last range that begins at or before it.
    """
    spark = goals.sparkSession
    goals = goals.filter("target > 0")
    total = goals.agg(F.sum("target").alias("t")).first()["t"] or 0.0
    places = round(total / block) or (1 if total > 0 else 0)
    shards = -(-places // slots)
    shard = spark.range(shards).select(
        F.col("id").alias("shard"), F.least(F.lit(slots), F.lit(places) - F.col("id") * slots).cast("int").alias("m")
    )
    # Shards differ in their length only, and only the last is shorter: ranges by length.
    lengths = sorted({n for n in (min(places, slots), places - (shards - 1) * slots) if n > 0}) or [0]
    e = goals.withColumn("m", F.explode(F.array(*map(F.lit, lengths)))).withColumn("expect", F.col("m") * F.col("target") / F.lit(total or 1.0))
    e = e.withColumns({"whole": F.floor("expect"), "part": F.col("expect") - F.floor("expect")})
    w = W.partitionBy("m").orderBy("key").rowsBetween(W.unboundedPreceding, -1)
    all_of = W.partitionBy("m")
    e = e.select(
        "m",
        "key",
        F.sum("whole").over(all_of).alias("fixed"),
        F.sum("part").over(all_of).alias("loose"),
        F.coalesce(F.sum("whole").over(w), F.lit(0)).cast("double").alias("at_whole"),
        F.coalesce(F.sum("part").over(w), F.lit(0.0)).alias("at_part"),
        "whole",
        "part",
    )
    two = F.explode(
        F.array(
            F.struct(F.col("at_whole").alias("x"), (F.col("whole") > 0).alias("some")),
            F.struct((F.col("fixed") + F.col("at_part")).alias("x"), (F.col("part") > 0).alias("some")),
        )
    )
    ranges = settle(e.select("m", "key", "fixed", "loose", two.alias("r")).filter("r.some").select("m", "key", "fixed", "loose", F.col("r.x").alias("x")))
    spans = shard.join(small(ranges), "m").select("shard", "x", F.lit(0).alias("kind"), "key", F.lit(None).cast("int").alias("place"))
    size_of = small(settle(ranges.groupBy("m").agg(F.first("fixed").alias("fixed"), F.first("loose").alias("loose"))))
    place = (
        shard.join(size_of, "m")
        .select("shard", "fixed", "loose", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("place"))
        .withColumn(
            "x",
            F.when(F.col("place") < F.col("fixed"), F.col("place").cast("double")).otherwise(
                F.col("fixed") + uniform(F.col("shard").cast("string"), F.col("place").cast("string")) * F.col("loose")
            ),
        )
        .select("shard", "x", F.lit(1).alias("kind"), F.lit(None).cast("string").alias("key"), "place")
    )
    w = W.partitionBy("shard").orderBy("x", "kind").rowsBetween(W.unboundedPreceding, 0)
    got = spans.unionByName(place).withColumn("key", F.last("key", ignorenulls=True).over(w))
    return got.filter("kind = 1").select("shard", "place", "key")


def assign(drawn: DataFrame, goals: DataFrame, block: int = BLOCK, most: int = MOST) -> DataFrame:
    """Adds to every place the block of its source: (shard, place, key, block_no, round)."""
    counts = drawn.groupBy("key", "shard").agg(F.count(F.lit(1)).alias("n"))
    counts = counts.withColumn("group", (F.col("shard") / F.lit(1024)).cast("bigint"))
    groups = counts.groupBy("key", "group").agg(F.sum("n").alias("n"))
    w = W.partitionBy("key").orderBy("group").rowsBetween(W.unboundedPreceding, -1)
    groups = groups.select("key", "group", F.coalesce(F.sum("n").over(w), F.lit(0)).alias("g0"))
    w = W.partitionBy("key", "group").orderBy("shard").rowsBetween(W.unboundedPreceding, -1)
    counts = counts.withColumn("s0", F.coalesce(F.sum("n").over(w), F.lit(0))).join(groups, ["key", "group"])
    counts = counts.select("key", "shard", (F.col("s0") + F.col("g0")).alias("begin"))
    w = W.partitionBy("shard", "key").orderBy("place")
    blocks = goals.filter("source_size > 0").select("key", F.ceil(F.col("source_size") / F.lit(float(block))).alias("n_blocks"))
    return (
        drawn.withColumn("i", F.row_number().over(w) - 1)
        .join(counts, ["key", "shard"])
        .join(small(blocks), "key")
        .withColumn("ordinal", F.col("begin") + F.col("i"))
        .withColumn("round", F.expr("ordinal div n_blocks"))
        .filter(F.col("round") < most)
        .withColumn("block_no", _permuted(F.col("ordinal") % F.col("n_blocks"), F.col("n_blocks"), F.col("key"), F.col("round")))
        .select("shard", "place", "key", "block_no", "round")
    )


def _round_key(half: Column, n: Column, key: Column, round_: Column, turn: int) -> Column:
    return F.pmod(F.xxhash64(F.lit(SEED), key, round_, F.lit(turn), half), n)


def _shuffled(x: Column, side: Column, key: Column, round_: Column) -> Column:
    """One pass of a four-turn Feistel network on the numbers below side * side."""
    left, right = F.floor(x / side).cast("bigint"), x % side
    for turn in range(4):
        left, right = right, (left + _round_key(right, side, key, round_, turn)) % side
    return left * side + right


def _permuted(i: Column, n: Column, key: Column, round_: Column) -> Column:
    """A pseudorandom permutation of 0..n-1, another one per source and round.

    The network permutes the numbers below the next square; one that falls on
    n or above is sent through again until it is below n.  At most one in
    ``n ** 0.5 / 2`` numbers needs that, and 32 passes always do below 33
    blocks and fail with a chance of less than 1e-20 above.
    """
    side = F.ceil(F.sqrt(n.cast("double"))).cast("bigint")
    return F.aggregate(
        F.sequence(F.lit(1), F.lit(32)),
        _shuffled(i, side, key, round_),
        lambda x, _: F.when(x < n, x).otherwise(_shuffled(x, side, key, round_)),
    )


def pieces(packed: DataFrame, block: int = BLOCK) -> DataFrame:
    """One row per document and block that it touches, with the words it has there."""
    b = float(block)
    last = F.floor((F.col("first") + F.col("size") - 1) / b)
    df = packed.select("key", "first", "doc_id", "size", F.explode(F.sequence(F.floor(F.col("first") / b), last)).alias("block_no"))
    start = F.greatest(F.col("first"), F.col("block_no") * block)
    end = F.least(F.col("first") + F.col("size"), (F.col("block_no") + 1) * block)
    return df.withColumns({"from": start - F.col("first"), "words": end - start})


def plan_mix(sized: DataFrame, block: int = BLOCK, slots: int = SLOTS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Targets, packed documents, and how often each block is taken."""
    goals = settle(targets(sized))
    taken = assign(draw(goals, block, slots), goals, block)
    return goals, pack(sized), taken.groupBy("key", "block_no").agg(F.count(F.lit(1)).alias("times"))


def mix_documents(docs: DataFrame, block: int = BLOCK, slots: int = SLOTS) -> DataFrame:
    """The mix as documents: for each time a document is taken, a row with the words taken.

    A document that is taken whole keeps its text as it was; otherwise its
    taken words are joined by single spaces.  The columns are those of ``docs``.
    """
    slim = settle(sizes(docs))
    _, packed, times = plan_mix(slim, block, slots)
    got = (
        pieces(packed, block)
        .join(times, ["key", "block_no"])
        .groupBy("key", "first")
        .agg(F.array_sort(F.collect_list(F.struct("from", "words", "times"))).alias("runs"))
    )
    whole = sizes(docs, F.struct(*docs.columns).alias("doc")).drop("source")
    rows = pack(whole).join(got, ["key", "first"]).withColumn("text", F.col("doc.text").cast("string"))
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(1), F.lit(MOST))))
    rows = rows.withColumn("mine", F.filter("runs", lambda r: r["times"] >= F.col("copy"))).filter(F.size("mine") > 0)
    n_mine = F.aggregate("mine", F.lit(0).cast("bigint"), lambda s, r: s + r["words"])
    words = F.regexp_extract_all("text", F.lit(f"({WORD})"), F.lit(1))
    rows = rows.withColumns({"whole": n_mine == F.col("size"), "words": F.when(n_mine < F.col("size"), words)})
    cut = F.array_join(F.flatten(F.transform("mine", lambda r: F.slice("words", (r["from"] + 1).cast("int"), r["words"].cast("int")))), " ")
    rows = rows.withColumn("_text", F.when(F.col("whole") | F.col("words").isNull(), F.col("text")).otherwise(cut))
    new = {"text": F.col("_text"), "n_chars": F.length("_text").cast("bigint")}
    return rows.select(*[(new[c] if c in new else F.col(f"doc.`{c}`")).alias(c) for c in docs.columns])


def op3_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    sized = settle(sizes(table(spark, sf_dir, "documents")))
    goals, packed, times = plan_mix(sized)
    by_doc = (
        pieces(packed)
        .join(times, ["key", "block_no"], "left")
        .groupBy("key", "first", "doc_id", "size")
        .agg(F.sum(F.coalesce(F.col("times"), F.lit(0)) * F.col("words")).alias("taken"))
        .drop("first")
    )
    empty = sized.filter("size = 0").select("key", "doc_id", "size", F.lit(0).cast("bigint").alias("taken"))
    return by_doc.unionByName(empty).join(small(goals), "key").select("doc_id", "size", "source_size", "target", "taken")


QUERIES = {"op3_mix_sources": op3_mix_sources}
