"""Approximate nearest neighbours: a navigable small-world graph per shard.

Equal vectors are one node, which keeps its smallest ids.  Nodes are dealt to
shards by hash, and each shard gets a hierarchical graph, stored as rows of
flat neighbour arrays.  Queries are searched in every shard, and the results
are merged.  Largest inner product becomes nearest point by one more
coordinate (the root of what a vector lacks to the longest of its shard), so
that the graph is built in a metric space.  Scores are inner products of the
original vectors in double precision.

Cases: vectors that are null, zero, or hold null or non-finite components take
no part, neither as queries nor as candidates; vectors of several lengths are
compared with those of their own length, each length in graphs of its own;
repeated rows of one id count once; ties go to the smaller id; with fewer
candidates than asked for all are returned; an empty table gives an empty
result; other columns are not looked at.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import settle, table

LINKS = 16
BUILD_WIDTH = 80
SEARCH_WIDTH = 96
SHARD_NODES = 32_768  # the work of a query grows with the number of shards and with the logarithm of their size
LEAST_SHARDS = 8  # of a table that is not tiny, so that building is spread
TOP = 20


class Graph:
    """Vectors of a shard and, per level, a flat array of neighbours (-1: free place)."""

    def __init__(self, points: np.ndarray, levels: np.ndarray | None = None, seed: int = 5):
        n = len(points)
        norms = np.einsum("ij,ij->i", points, points)
        more = np.sqrt(np.maximum(norms.max(initial=0) - norms, 0))
        self.points = np.ascontiguousarray(np.hstack([points, more[:, None]]), np.float32)
        if levels is None:
            u = np.random.default_rng(seed).random(n)
            levels = np.minimum((-np.log(1 - u) / np.log(LINKS)).astype(np.int32), 8)
        self.levels = levels
        top = int(levels.max(initial=0))
        self.wide = [2 * LINKS] + [LINKS] * top
        self.links = [np.full((n, self.wide[k]), -1, np.int32) for k in range(top + 1)]
        self.entry = int(levels.argmax()) if n else -1

    def _far(self, q: np.ndarray, ids: np.ndarray) -> np.ndarray:
        d = self.points[ids] - q
        return np.einsum("ij,ij->i", d, d)

    def _search(self, q, start, width, level, seen):
        """The ``width`` nearest nodes found on a level, as (distance, node), nearest first."""
        links = self.links[level]
        stamp = self.stamp = self.stamp + 1
        seen[[s for _, s in start]] = stamp
        todo = list(start)
        heapq.heapify(todo)
        best = [(-d, s) for d, s in start]
        heapq.heapify(best)
        while todo:
            d, s = heapq.heappop(todo)
            if len(best) >= width and d > -best[0][0]:
                break
            near = links[s]
            near = near[near >= 0]
            near = near[seen[near] != stamp]
            if not len(near):
                continue
            seen[near] = stamp
            far = self._far(q, near)
            if len(best) >= width:
                ok = far < -best[0][0]
                near, far = near[ok], far[ok]
            for e, t in zip(far.tolist(), near.tolist(), strict=True):
                if len(best) < width:
                    heapq.heappush(best, (-e, t))
                    heapq.heappush(todo, (e, t))
                elif e < -best[0][0]:
                    heapq.heapreplace(best, (-e, t))
                    heapq.heappush(todo, (e, t))
        return sorted((-d, s) for d, s in best)

    def _choose(self, found, most):
        """Neighbours that are nearer to the node than to one chosen before; then the nearest others."""
        ids = np.array([s for _, s in found])
        if len(ids) <= most:
            return ids
        p = self.points[ids]
        sq = np.einsum("ij,ij->i", p, p)
        between = sq[:, None] + sq[None, :] - 2 * (p @ p.T)
        blocked = np.zeros(len(ids), bool)
        dist = np.array([d for d, _ in found])
        chosen, spare = [], []
        for i in range(len(ids)):
            if blocked[i]:
                spare.append(i)
                continue
            chosen.append(i)
            if len(chosen) == most:
                break
            blocked |= between[i] < dist
        return ids[(chosen + spare)[:most]]

    def build(self):
        n = len(self.points)
        seen, self.stamp = np.zeros(n, np.int64), 0
        if n < 2:
            return self
        order = np.concatenate([[self.entry], np.delete(np.arange(n), self.entry)])
        for s in order[1:]:
            q, level = self.points[s], int(self.levels[s])
            at = [(float(self._far(q, np.array([self.entry]))[0]), self.entry)]
            for k in range(len(self.links) - 1, -1, -1):
                if k > level:
                    at = self._search(q, at[:1], 1, k, seen)
                    continue
                at = self._search(q, at, BUILD_WIDTH, k, seen)
                mine = self._choose(at, LINKS)
                self.links[k][s, : len(mine)] = mine
                for t in mine:
                    row = self.links[k][t]
                    free = np.flatnonzero(row < 0)
                    if len(free):
                        row[free[0]] = s
                    else:
                        ids = np.append(row, s)
                        far = self._far(self.points[t], ids)
                        o = np.argsort(far, kind="stable")
                        keep = self._choose(list(zip(far[o].tolist(), ids[o].tolist(), strict=True)), self.wide[k])
                        row[:] = -1
                        row[: len(keep)] = keep
        return self

    def search(self, q: np.ndarray, top: int, seen: np.ndarray, width: int = SEARCH_WIDTH) -> list[int]:
        if self.entry < 0:
            return []
        q = np.append(q, 0).astype(np.float32)
        at = [(float(self._far(q, np.array([self.entry]))[0]), self.entry)]
        for k in range(len(self.links) - 1, 0, -1):
            at = self._search(q, at[:1], 1, k, seen)
        return [s for _, s in self._search(q, at, max(width, top), 0, seen)[:top]]


def usable(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(id, v): vectors in double precision that take part; repeated ids count once."""
    v = F.col(vec_col).cast("array<double>")
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))) & F.exists(v, lambda x: x != 0)
    df = vectors.select(F.col(id_col).cast("bigint").alias("id"), v.alias("v")).filter(F.col("id").isNotNull() & fine)
    # Zero and minus zero are the same component.
    return df.withColumn("v", F.transform("v", lambda x: x + 0.0)).dropDuplicates(["id"])


def nodes(points: DataFrame, top: int = TOP) -> DataFrame:
    """(node, v, ids): distinct vectors, each with its top + 1 smallest ids.

    More are never needed: a result has ``top`` ids besides the query's own.
    Every task keeps that many of a vector, however many rows share it.
    """
    first = points.withColumn("r", F.row_number().over(W.partitionBy("v").orderBy("id"))).filter(F.col("r") <= top + 1)
    return first.groupBy("v").agg(F.array_sort(F.collect_list("id")).alias("ids")).select(F.col("ids")[0].alias("node"), "v", "ids")


def build_index(node_rows: DataFrame, shards: int) -> DataFrame:
    """(shard, node, v, level, links): a row per node; links hold the levels one after another."""

    def run(batches):
        got: dict[tuple[int, int], list] = {}
        for batch in batches:
            for shard, node, v in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                got.setdefault((shard, len(v)), []).append((node, v))
        for shard, dims in list(got):
            rows = got.pop((shard, dims))
            rows.sort(key=lambda r: r[0])
            g = Graph(np.array([v for _, v in rows], np.float64)).build()
            links = [np.concatenate([g.links[k][i] for k in range(g.levels[i] + 1)]).tolist() for i in range(len(rows))]
            for at in range(0, len(rows), 1024):
                part = rows[at : at + 1024]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([shard] * len(part), pa.int32()),
                        pa.array([n for n, _ in part], pa.int64()),
                        pa.array([v for _, v in part], pa.list_(pa.float64())),
                        pa.array(g.levels[at : at + len(part)], pa.int32()),
                        pa.array(links[at : at + len(part)], pa.list_(pa.int32())),
                    ],
                    ["shard", "node", "v", "level", "links"],
                )

    shard = F.pmod(F.xxhash64("node"), F.lit(shards)).cast("int").alias("shard")
    return (
        node_rows.select(shard, "node", "v")
        .repartition(shards, "shard")
        .mapInArrow(run, "shard int, node bigint, v array<double>, level int, links array<int>")
    )


def _loaded(rows: list) -> Graph:
    """A shard's graph from its rows, which come in the order of their nodes."""
    g = Graph(np.array([r[1] for r in rows], np.float64), np.array([r[2] for r in rows], np.int32))
    for i, (_, _, level, links) in enumerate(rows):
        at = 0
        for k in range(level + 1):
            g.links[k][i] = links[at : at + g.wide[k]]
            at += g.wide[k]
    return g


def search_index(index: DataFrame, queries: DataFrame, shards: int, top: int = TOP, width: int = SEARCH_WIDTH) -> DataFrame:
    """(query, node, score): the nodes found in each shard.

    A shard's rows come first in the stream, then the queries, which are never
    held together.
    """
    asked = queries.select(
        F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), F.lit(1).alias("kind"), F.col("node"), "v",
        F.lit(None).cast("int").alias("level"), F.lit(None).cast("array<int>").alias("links"),
    )
    stored = index.select("shard", F.lit(0).alias("kind"), "node", "v", "level", "links")
    rows = stored.unionByName(asked).withColumn("dims", F.size("v")).repartition(shards, "shard").sortWithinPartitions("shard", "dims", "kind", "node").drop("dims")

    def run(batches):
        shard, held, graph, seen = None, [], None, None
        for batch in batches:
            out: list[list] = [[], [], []]
            for s, kind, node, v, level, links in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (s, len(v)) != shard:
                    shard, held, graph = (s, len(v)), [], None
                if kind == 0:
                    held.append((node, v, level, links))
                    continue
                if not held:
                    continue
                if graph is None:
                    graph, seen = _loaded(held), np.zeros(len(held), np.int64)
                    graph.stamp = 0
                    exact = np.array([r[1] for r in held], np.float64)
                    names = [r[0] for r in held]
                q = np.array(v, np.float64)
                got = graph.search(q, top, seen, width)
                out[0] += [node] * len(got)
                out[1] += [names[i] for i in got]
                out[2] += (exact[got] @ q).tolist()
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], ["query", "node", "score"])

    return rows.mapInArrow(run, "query bigint, node bigint, score double")


def nearest(vectors: DataFrame, queries: DataFrame, top: int = TOP, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score) for every query row, among all other rows."""
    points = settle(usable(vectors, id_col, vec_col))
    asked = usable(queries, id_col, vec_col)
    node_rows = settle(nodes(points, top))
    count = node_rows.count()
    shards = max(1, -(-count // SHARD_NODES), min(LEAST_SHARDS, -(-count // 2048)))
    index = settle(build_index(node_rows, shards))
    # Equal queries are searched once.
    distinct = settle(asked.groupBy("v").agg(F.min("id").alias("node")))
    found = search_index(index, distinct, shards, top + 1)
    best = (
        found.join(node_rows.select("node", "ids"), "node")
        .withColumn("r", F.row_number().over(W.partitionBy("query").orderBy(F.desc("score"), "node")))
        .filter(F.col("r") <= top + 1)
        .select("query", F.explode("ids").alias("vec_id"), "score")
        .withColumn("r", F.row_number().over(W.partitionBy("query").orderBy(F.desc("score"), "vec_id")))
        .filter(F.col("r") <= top + 1)
        .groupBy("query")
        .agg(F.array_sort(F.collect_list(F.struct("r", "vec_id", "score"))).alias("near"))
    )
    per_query = asked.join(distinct, "v").select(F.col("id").alias("query_id"), F.col("node").alias("query")).join(best, "query")
    others = F.slice(F.filter("near", lambda x: x["vec_id"] != F.col("query_id")), 1, top)
    return per_query.select("query_id", F.posexplode(others).alias("pos", "x")).select(
        "query_id", (F.col("pos") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score")
    )


def op2_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return nearest(vectors, vectors.filter(F.col("vec_id") % 20 == 0))


QUERIES = {"op2_nearest_vectors": op2_nearest_vectors}
