"""Bulk-packed tree of bounding boxes, one table of nodes and one of leaf entries.

Entries are sorted along a z-curve over quantile-ranked features and cut into
leaves of at most M; parents follow by even division of the order, so that all
leaves are equally deep and every node but the root holds M / 2 to M entries.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property
from functools import reduce as fold

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .blocks import build_blocks, interleave
from .features import chunk_features, names, rows_of, window_features
from .penetrate import box_contains_box
from .plans import lean, settle, small, stored
from .windows import chunk_points

CUTS = 255
MAX_FILL, MIN_FILL = 20, 8


@dataclass
class Index:
    """Windows of length n, in clustered blocks for searches and, made when first asked for, as one tree of node and entry tables."""

    n: int
    c: int
    reduce: str
    k: int
    chunks: DataFrame
    points: DataFrame
    make: Callable[[], tuple[int, DataFrame, DataFrame]]
    blocks: DataFrame | None = None
    base: DataFrame | None = None

    @cached_property
    def _tree(self) -> tuple[int, DataFrame, DataFrame]:
        return self.make()

    @property
    def top(self) -> int:
        return self._tree[0]

    @property
    def nodes(self) -> DataFrame:
        return self._tree[1]

    @property
    def leaf_entries(self) -> DataFrame:
        return self._tree[2]


def z_cuts(feats: DataFrame, k: int) -> tuple[list[np.ndarray], int]:
    """Quantiles of every feature, and the number of windows."""
    at = [i / (CUTS + 1) for i in range(1, CUTS + 1)]
    row = feats.agg(F.count(F.lit(1)).alias("many"), *[F.percentile_approx(c, at, 1000).alias(c) for c in names(k)]).first()
    return [np.array(row[c] or [], float) for c in names(k)], row["many"]


def with_zkey(feats: DataFrame, k: int) -> DataFrame:
    cols, (cuts, _) = names(k), z_cuts(feats, k)

    def run(batches):
        for batch in batches:
            x = np.column_stack([batch.column(batch.schema.get_field_index(c)).to_numpy() for c in cols]) if batch.num_rows else np.zeros((0, k))
            ranks = np.column_stack([np.searchsorted(cuts[j], x[:, j]) for j in range(k)]).astype(np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(interleave(ranks))], [*batch.schema.names, "zkey"])

    shape = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in feats.schema.fields)
    return feats.mapInArrow(run, shape + ", zkey bigint")


def with_tiles(feats: DataFrame, k: int, most: int = MAX_FILL) -> DataFrame:
    """The same with slabs in turn: cut by the first feature, each slab by the second, and so on.

    Cut points are quantiles per slab, of which there are few: as many as there
    are leaves at the last cut.  Entries of a last slab stay together.
    """
    cols = names(k)
    leaves = max(1, -(-feats.count() // most))
    df = feats.withColumn("zkey", F.lit(0).cast("bigint"))
    for j, c in enumerate(cols):
        cuts = max(1, round(leaves ** (1 / (k - j))))
        leaves = max(1, -(-leaves // cuts))
        if cuts == 1:
            continue
        at = [i / cuts for i in range(1, cuts)]
        slabs = settle(df.groupBy("zkey").agg(F.percentile_approx(c, at, 1000).alias("cuts")))
        value = F.col(c)
        inside = F.size(F.filter("cuts", lambda x: x < value))  # noqa: B023 - used at once
        df = settle(df.join(small(slabs), "zkey").withColumn("zkey", F.col("zkey") * cuts + inside).drop("cuts"))
    return df


def assign_leaves(keyed: DataFrame, parts: int, most: int = MAX_FILL) -> DataFrame:
    """Adds part_id and local (number of the leaf in its part)."""
    order = keyed.repartitionByRange(parts, "zkey").sortWithinPartitions("zkey", "series_id", "pos")

    def run(batches):
        part, nxt, held = TaskContext.get().partitionId(), 0, []

        def out(tab, sizes):
            nonlocal nxt
            leaf = np.repeat(np.arange(nxt, nxt + len(sizes)), sizes)
            nxt += len(sizes)
            tab = tab.append_column("part_id", pa.array(np.full(len(leaf), part, np.int32))).append_column("local", pa.array(leaf.astype(np.int64)))
            return tab.to_batches()

        for batch in batches:
            held.append(batch)
            tab = pa.Table.from_batches(held)
            full = max(0, tab.num_rows // most - 1)
            if full:
                yield from out(tab.slice(0, full * most), [most] * full)
            held = tab.slice(full * most).to_batches()
        if held:
            tab = pa.Table.from_batches(held)
            if tab.num_rows:
                groups = -(-tab.num_rows // most)
                yield from out(tab, [len(x) for x in np.array_split(np.arange(tab.num_rows), groups)])

    shape = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in keyed.schema.fields)
    return order.mapInArrow(run, shape + ", part_id int, local bigint")


def _boxes(df: DataFrame, key: str, k: int, leaf: bool) -> list:
    low = [F.min(f"f{i}" if leaf else f"lo{i}").alias(f"lo{i}") for i in range(1, k + 1)]
    high = [F.max(f"f{i}" if leaf else f"hi{i}").alias(f"hi{i}") for i in range(1, k + 1)]
    return [F.count(F.lit(1)).cast("int").alias("fill"), F.min("part_id").alias("part_id"), *low, *high]


def build_levels(entries: DataFrame, k: int, most: int = MAX_FILL) -> tuple[DataFrame, int]:
    """Nodes of all levels from leaf entries; each level has 1 / M of the rows of the one below."""
    return levels_above(settle(entries.groupBy(F.col("leaf_id").alias("node_id")).agg(*_boxes(entries, "leaf_id", k, True))), k, most)


def levels_above(level: DataFrame, k: int, most: int = MAX_FILL) -> tuple[DataFrame, int]:
    """The same from the leaves (node_id, fill, part_id, lo1.., hi1..)."""
    out, top = None, 0
    while True:
        count = level.count()
        groups = max(1, -(-count // most))
        parent = F.floor(F.col("node_id") * groups / F.lit(max(count, 1))).cast("bigint")
        level = level.withColumns({"level": F.lit(top), "parent_id": F.lit(None).cast("bigint") if count <= 1 else parent})
        out = level if out is None else out.unionByName(level)
        if count <= 1:
            return out, top
        level = settle(level.groupBy(F.col("parent_id").alias("node_id")).agg(*_boxes(level, "parent_id", k, False)))
        top += 1


def _planes(x: np.ndarray) -> bytes:
    """Numbers byte by byte, so that the bytes that are alike compress."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes() if len(x) else b""


def _numbers(data: bytes, kind) -> np.ndarray:
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(width, -1).T).reshape(-1).view(kind)


def _cut_by(columns: list[np.ndarray], part: np.ndarray, first: int, last: int):
    """(part, count, data) of the parts from ``first`` to before ``last``."""
    order = np.argsort(part, kind="stable")
    at = np.searchsorted(part[order], np.arange(first, last + 1))
    for i, (a, z) in enumerate(zip(at[:-1], at[1:], strict=True)):
        if z > a:
            yield first + i, int(z - a), b"".join(_planes(np.ascontiguousarray(c[order[a:z]])) for c in columns)


def pack_boxes(chunks: DataFrame, n: int, c: int = 3, reduce: str = "fourier", most: int = MAX_FILL) -> tuple[int, DataFrame]:
    """(level of the root, nodes) of the tree of ``build_tree`` in z-order, whose entries are kept nowhere.

    Features are made anew from the values wherever they are wanted.  A task deals
    its windows to ranges of the z-curve, a row per range; a few ranges at a time, so
    that what is shuffled at once follows the values and not the features.
    """
    spark, k = chunks.sparkSession, len(rows_of(n, c, reduce))
    feats = chunk_features(chunks, n, c, reduce)
    cuts, total = z_cuts(feats, k)
    parts = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), total // (most * 20)))
    places = [8, 8, 4, *[8] * k]
    kinds = [np.int64, np.int64, np.int32, *[np.float64] * k]

    def keys(batch):
        x = np.column_stack([batch.column(f).to_numpy() for f in names(k)]) if batch.num_rows else np.zeros((0, k))
        ranks = np.column_stack([np.searchsorted(cuts[j], x[:, j]) for j in range(k)]).astype(np.int64)
        return x, interleave(ranks)

    def zkeys(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(keys(batch)[1])], ["zkey"])

    # Which windows tell the ends of the ranges decides only how even they are.
    some = chunk_features(chunks.filter(F.pmod(F.xxhash64("series_id", "chunk_id"), F.lit(16)) == 0), n, c, reduce) if total > 1 << 20 else feats
    at = [i / parts for i in range(1, parts)]
    ends = np.array((some.mapInArrow(zkeys, "zkey bigint").agg(F.percentile_approx("zkey", at, 10_000)).first()[0] or []) if at else [], np.int64)

    def one(first, last):
        def deal(batches):
            for batch in batches:
                x, z = keys(batch)
                rows = list(_cut_by([z, batch.column("series_id").to_numpy(), batch.column("pos").to_numpy(), *x.T], np.searchsorted(ends, z), first, last))
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.int32(), pa.int64(), pa.binary()))], ["part_id", "many", "data"])

        def pack(batches):
            held: dict[int, list] = {}
            for batch in batches:
                for part, many, data in zip(*batch.columns, strict=True):
                    held.setdefault(part.as_py(), []).append((many.as_py(), data.as_py()))
            for part in list(held):
                got = held.pop(part)
                cols = [[] for _ in kinds]
                for many, data in got:
                    begin = 0
                    for col, kind, width in zip(cols, kinds, places, strict=True):
                        col.append(_numbers(data[begin : begin + many * width], kind))
                        begin += many * width
                del got
                z, s, pos = (np.concatenate(x) for x in cols[:3])
                order = np.lexsort((pos, s, z))
                full = max(0, len(z) // most - 1)
                rest = np.array_split(np.arange(full * most, len(z)), -(-(len(z) - full * most) // most))
                start = np.concatenate([np.arange(full) * most, [x[0] for x in rest]]).astype(np.int64)
                low, high = [], []
                for i in range(k):
                    f = np.concatenate(cols[3 + i])[order]
                    cols[3 + i] = None
                    low.append(np.minimum.reduceat(f, start))
                    high.append(np.maximum.reduceat(f, start))
                fill = np.diff(np.append(start, len(z))).astype(np.int32)
                arrays = [np.full(len(start), part, np.int32), np.arange(len(start)), fill, *low, *high]
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in arrays], ["part_id", "local", "fill", *[f"lo{i + 1}" for i in range(k)], *[f"hi{i + 1}" for i in range(k)]])

        shape = "part_id int, local bigint, fill int, " + ", ".join(f"{x}{i + 1} double" for x in ("lo", "hi") for i in range(k))
        dealt = feats.mapInArrow(deal, "part_id int, many bigint, data binary").repartition(max(1, min(parts, last - first)), "part_id")
        return lean(dealt.mapInArrow(pack, shape))

    turns = max(1, min(parts, round(k / 6)))
    bounds = [parts * i // turns for i in range(turns + 1)]
    packed = fold(DataFrame.unionByName, [one(a, z) for a, z in zip(bounds[:-1], bounds[1:], strict=True)])
    per = packed.groupBy("part_id").agg((F.max("local") + 1).alias("leaves"))
    before = W.orderBy("part_id").rowsBetween(W.unboundedPreceding, -1)  # one row per part
    base = per.select("part_id", F.coalesce(F.sum("leaves").over(before), F.lit(0)).alias("base"))
    leaves = packed.join(small(settle(base)), "part_id").withColumn("node_id", F.col("base") + F.col("local")).drop("base", "local")
    nodes, top = levels_above(leaves, k, most)
    return top, nodes


def build_tree(points: DataFrame, n: int, c: int = 3, reduce: str = "fourier", most: int = MAX_FILL, order: str = "zorder") -> tuple[int, DataFrame, DataFrame]:
    """(level of the root, nodes, leaf entries) of one tree over all windows."""
    feats = settle(window_features(points, n, c, reduce))
    k = len(rows_of(n, c, reduce))
    parts = max(1, min(int(points.sparkSession.conf.get("spark.sql.shuffle.partitions")), feats.count() // (most * 20)))
    keyed = with_zkey(feats, k) if order == "zorder" else with_tiles(feats, k, most)
    packed = settle(assign_leaves(keyed, parts, most))
    per = packed.groupBy("part_id").agg((F.max("local") + 1).alias("leaves"))
    before = W.orderBy("part_id").rowsBetween(W.unboundedPreceding, -1)  # one row per part
    base = per.select("part_id", F.coalesce(F.sum("leaves").over(before), F.lit(0)).alias("base"))
    entries = settle(packed.join(small(settle(base)), "part_id").withColumn("leaf_id", F.col("base") + F.col("local")).drop("base", "local", "zkey"))
    nodes, top = build_levels(entries, k, most)
    return top, settle(nodes), entries


def build_packed(points: DataFrame, n: int, c: int = 3, reduce: str = "fourier", most: int = MAX_FILL, order: str = "zorder", boxes_only: bool = False) -> Index:
    """``order`` (zorder or tile) is that of the one tree; blocks are in z-order.

    With ``boxes_only`` there are no blocks and no entries, only the nodes of the tree in z-order.
    """
    if boxes_only:
        if order != "zorder":
            raise ValueError(order)
        chunks = lean(chunk_points(points, n), stored)
        return Index(n, c, reduce, len(rows_of(n, c, reduce)), chunks, points, lambda: (*pack_boxes(chunks, n, c, reduce, most), None))
    chunks = settle(chunk_points(points, n))
    blocks = stored(build_blocks(chunks, n, c, reduce, most))
    return Index(n, c, reduce, len(rows_of(n, c, reduce)), chunks, points, lambda: build_tree(points, n, c, reduce, most, order), blocks)


def check_invariants(index: Index, most: int = MAX_FILL, least: int = MIN_FILL) -> DataFrame:
    """One row: numbers of nodes that break a rule, and of windows that are not in exactly one leaf."""
    low, high = [F.col(f"lo{i}") for i in range(1, index.k + 1)], [F.col(f"hi{i}") for i in range(1, index.k + 1)]
    up = index.nodes.select(F.col("node_id").alias("up"), (F.col("level") - 1).alias("level"), *[F.col(x).alias(f"p{x}") for x in index.nodes.columns if x[:2] in ("lo", "hi")])
    both = index.nodes.join(up, (F.col("parent_id") == F.col("up")) & (index.nodes["level"] == up["level"]), "left")
    inside = box_contains_box([F.col(f"plo{i}") for i in range(1, index.k + 1)], [F.col(f"phi{i}") for i in range(1, index.k + 1)], low, high)
    root = F.col("parent_id").isNull()
    bad = both.agg(
        F.count_if(~root & ((F.col("fill") > most) | (F.col("fill") < least))).alias("bad_fill"),
        F.count_if(~root & ~F.coalesce(inside, F.lit(False))).alias("outside_parent"),
        (F.count_if(root) - 1).alias("extra_roots"),
    )
    twice = index.leaf_entries.groupBy("series_id", "pos").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").agg(F.count(F.lit(1)).alias("windows_twice"))
    return bad.join(F.broadcast(twice), F.lit(True))  # one row each
