"""Removal of long repeated passages by compaction of a de Bruijn graph.

Words are letters, and a window of ``SPAN`` words is an edge between its first
and its last ``SPAN - 1`` words.  A run of edges that share one minimizer (the
smallest hash among their ``K``-word parts) stands for a nonbranching path: it
is compacted as the document is read, and stands for all its edges.  Joins over these paths then tell what
is repeated, from coarse to fine:

1. a path whose minimizer is found nowhere else, and once in the path,
   repeats no edge, as equal edges have equal minimizers;
2. a path found twice repeats all its edges;
3. only paths that branch - other paths have the same minimizer - or that
   return to it are resolved into edges, which are counted one by one.

Repeated edges go back to their source coordinates (document, first word,
number of edges).  Paths and edges are equal only if a second, independent hash
of the words at their coordinates agrees, too.  Covered words are then removed, and the rest is joined.

Cases: null and empty texts have no words; a text shorter than a window loses
nothing; repeated rows are repeats of each other, and lose all windows; rows
that share a doc_id, or have none, are told apart by a hash of the text; windows
that overlap themselves count each place; a very long run of one minimizer is cut
into several paths; an empty table gives an empty result; other columns are not
looked at.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import settle, table
from .words import cut, hashes, text_pieces, windows

SPAN = 35
K = 8
LONGEST = 1 << 22  # edges of a path
_MINI, _ONE, _TWO = 3, 5, 6


def _least_in(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every run of w entries."""
    run, size = h, 1
    while size * 2 <= w:
        run = np.minimum(run[:-size], run[size:])
        size *= 2
    n = len(h) - w + 1
    return np.minimum(run[:n], run[w - size : w - size + n])


def _spans_hash(words: np.ndarray, starts: np.ndarray, sizes: np.ndarray, seed: int) -> np.ndarray:
    """A hash of the words of each span (start, size), by windows of binary lengths."""
    out = sizes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    at, left, size = starts.copy(), sizes.copy(), 1
    top = 1 << int(sizes.max()).bit_length() if len(sizes) else 1
    while size < top:
        some = np.flatnonzero(left & size)
        if len(some):
            h = windows(words, size, seed + size)
            out[some] = (out[some] ^ h[at[some]]) * np.uint64(0xFF51AFD7ED558CCD)
            out[some] ^= out[some] >> np.uint64(29)
            at[some] += size
        size *= 2
    return out


def _paths(words: np.ndarray, before: np.ndarray, span: int, k: int):
    """Compacted paths of a run of texts: (text, place, minimizer, hash, second hash).

    The place packs the first word, the number of edges and whether the path returns to its minimizer.
    """
    n = np.diff(before)
    if len(words) < span:
        return None
    parts = windows(words, k, _MINI)
    mini = _least_in(parts, span - k + 1)
    text = np.repeat(np.arange(len(n)), n)[: len(mini)]
    place = np.arange(len(words))[: len(mini)] - before[text]
    inside = place + span <= n[text]
    new = np.ones(len(mini), bool)
    new[1:] = (mini[1:] != mini[:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    if len(mini) > LONGEST:  # a longer run, as of one word, is several paths, so that the number of edges fits its bits
        more = np.diff(np.append(first, len(mini))) // LONGEST
        first = np.sort(np.concatenate([first, *[f + LONGEST * np.arange(1, m + 1) for f, m in zip(first[more > 0], more[more > 0], strict=True)]]))
        first = first[first < len(mini)]
    edges = np.add.reduceat(inside.astype(np.int64), first) if len(first) else first
    first, edges = first[edges > 0], edges[edges > 0]
    if not len(first):
        return None
    # Is the minimizer met once? Compare its leftmost place in the first edge with its rightmost in the last.
    view = np.lib.stride_tricks.sliding_window_view(parts, span - k + 1)
    left = first + (view[first] == mini[first, None]).argmax(axis=1)
    right = first + edges - 1 + (span - k) - (view[first + edges - 1][:, ::-1] == mini[first, None]).argmax(axis=1)
    at = (place[first] << 24) | (edges << 1) | (left != right)
    return text[first], at, mini[first], *[_spans_hash(words, first, edges + span - 1, seed) for seed in (_ONE, _TWO)]


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64) if x.dtype == np.uint64 else x.astype(np.int64), pa.int64())


def compact(docs: DataFrame, span: int = SPAN, k: int = K) -> DataFrame:
    """(mini, path, second, key, at): one row per compacted path and place.

    ``at`` holds the first word (above bit 24), the number of edges (above bit
    1) and whether the path returns to its minimizer (bit 0).
    """

    def run(batches):
        for batch in batches:
            keys = batch.column(0).to_numpy(zero_copy_only=False)
            for row, data, offsets in text_pieces(batch.column(1)):
                starts, ends, before = cut(data, offsets)
                got = _paths(hashes(data, starts, ends), before, span, k)
                if got is not None:
                    text, at, mini, path, second = got
                    yield pa.RecordBatch.from_arrays(
                        [_long(mini), _long(path), _long(second), _long(keys[row + text]), _long(at)], ["mini", "path", "second", "key", "at"]
                    )

    return docs.select("key", "text").mapInArrow(run, "mini bigint, path bigint, second bigint, key bigint, at bigint")


def _edges(docs: DataFrame, asked: DataFrame, span: int) -> DataFrame:
    """(one, two, alone, key, place): the edges of the asked paths, hashed from their coordinates.

    ``docs`` (key, doc_id, text) is dealt by key and taken with all its columns, as
    ``remove_repeats`` does, so that the texts are shuffled once for both.
    """
    spans = asked.groupBy("key").agg(F.collect_list(F.struct("at", "alone")).alias("spans"))

    def run(batches):
        for batch in batches:
            keys, lists = batch.column(0).to_numpy(zero_copy_only=False), batch.column(3)
            ats, alone = lists.flatten().field(0).to_numpy(), lists.flatten().field(1).to_numpy(zero_copy_only=False)
            bounds = np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int64)
            for row, data, offsets in text_pieces(batch.column(2)):
                starts, ends, before = cut(data, offsets)
                words = hashes(data, starts, ends)
                one, two = windows(words, span, _ONE), windows(words, span, _TWO)
                last = row + len(offsets) - 1
                at = ats[bounds[row] : bounds[last]]
                own = np.repeat(np.arange(row, last), np.diff(bounds[row : last + 1]))
                count = (at >> 1) & 0x7FFFFF
                begin = at >> 24
                place = np.repeat(begin, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
                text = np.repeat(own, count)
                index = before[text - row] + place
                yield pa.RecordBatch.from_arrays(
                    [
                        _long(one[index]),
                        _long(two[index]),
                        pa.array(np.repeat(alone[bounds[row] : bounds[last]], count), pa.int32()),
                        _long(keys[text]),
                        _long(place),
                    ],
                    ["one", "two", "alone", "key", "place"],
                )

    return docs.join(spans, "key").select("key", "doc_id", "text", "spans").mapInArrow(
        run, "one bigint, two bigint, alone int, key bigint, place bigint"
    )


def repeated(docs: DataFrame, dealt: DataFrame, span: int = SPAN, k: int = K) -> DataFrame:
    """(key, at): source coordinates of all repeated edges, path by path where possible; ``dealt`` are the same rows dealt by key."""
    paths = compact(docs, span, k)
    minis = paths.groupBy("mini").agg(
        F.count(F.lit(1)).alias("n"),
        *[f(c).alias(f"{name}_{c}") for c in ("path", "second") for f, name in ((F.min, "lo"), (F.max, "hi"))],
        F.max(F.col("at").bitwiseAND(1)).alias("returns"),
    )
    minis = minis.filter("n > 1 or returns = 1").select("mini", F.expr("n = 1 or lo_path <> hi_path or lo_second <> hi_second").alias("forked"))
    met = settle(paths.join(minis, "mini"))
    whole = met.filter("not forked").select("key", "at")
    forks = met.filter("forked").drop("forked")
    # One place stands for a path; a path found once has one.
    per = settle(forks.groupBy("mini", "path", "second").agg(F.count(F.lit(1)).alias("times"), F.first("key").alias("key"), F.first("at").alias("at")))
    again = forks.join(per.filter("times > 1").select("mini", "path", "second"), ["mini", "path", "second"], "left_semi").select("key", "at")
    edges = _edges(dealt, per.select("key", "at", (F.col("times") == 1).cast("int").alias("alone")), span)
    counted = edges.groupBy("one", "two").agg(F.count(F.lit(1)).alias("times")).filter("times > 1").select("one", "two")
    single = edges.filter("alone = 1").join(counted, ["one", "two"], "left_semi").select("key", (F.shiftleft("place", 24) + 2).alias("at"))
    return whole.unionByName(again).unionByName(single)


def with_key(docs: DataFrame) -> DataFrame:
    """A number for each row: a hash of the doc_id, of whether it is null, and of the whole text.

    Equal rows share a key and are then told apart by nothing, which is right,
    as each of them repeats the other.
    """
    return docs.withColumn("key", F.xxhash64(F.col("doc_id").isNull(), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), "text"))


def remove_repeats(docs: DataFrame, span: int = SPAN, k: int = K) -> DataFrame:
    """doc_id, n_words, n_removed, kept (the words that stay, joined by single spaces)."""
    docs = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    keyed = with_key(docs)
    dealt = keyed.select("key", "doc_id", "text").repartition("key")
    found = repeated(keyed, dealt, span, k).groupBy("key").agg(F.collect_set("at").alias("spans"))  # equal rows have the same

    def run(batches):
        for batch in batches:
            lists = batch.column(3)
            n, gone, kept = [], [], []
            for row, data, offsets in text_pieces(batch.column(2)):
                starts, ends, before = cut(data, offsets)
                raw = data.tobytes()
                for i in range(len(offsets) - 1):
                    a, z = before[i], before[i + 1]
                    mark = np.zeros(z - a + 1, np.int64)
                    spans = lists[row + i].values
                    if spans is not None and len(spans):
                        at = spans.to_numpy()
                        np.add.at(mark, at >> 24, 1)
                        np.add.at(mark, (at >> 24) + ((at >> 1) & 0x7FFFFF) + span - 1, -1)
                    stay = np.flatnonzero(np.cumsum(mark[:-1]) == 0) + a
                    n.append(int(z - a))
                    gone.append(int(z - a - len(stay)))
                    kept.append(b" ".join([raw[s:e] for s, e in zip(starts[stay].tolist(), ends[stay].tolist(), strict=True)]).decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays(
                [batch.column(1), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_words", "n_removed", "kept"]
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return dealt.join(found, "key", "left").select("key", "doc_id", "text", "spans").mapInArrow(
        run, f"doc_id {kind}, n_words bigint, n_removed bigint, kept string"
    )


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


QUERIES = {"op4_substring_dedup": op4_substring_dedup}
