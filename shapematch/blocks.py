"""Clustered blocks: the values of some chunks and a packed tree over their windows, in one row.

A block is searched where it lies.  All queries go down its tree together, pair
by pair of node and query, in numpy; what is left is verified on the values that
lie beside the tree, so that a search shuffles nothing.  Queries that cross many of
the leaves of a block, as they do with wide bounds, are compared with all its
windows by a matrix product instead, if there are enough of them to pay for
removing the means of all windows.

Boxes and features are 32-bit numbers; tests are widened by more than their
rounding, and every result is verified on the values in double precision.
"""

from __future__ import annotations

import time
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .features import rows_of
from .plans import settle
from .windows import CHUNK

BLOCK = 32_768  # windows of a block, about
QUERY_LIMIT = 100_000  # queries of one search; more are searched in turns
# What an entry of a crossed leaf, and a window whose mean is removed for all queries, cost against a window in a product (measured).
ENTRY_COST, WINDOW_COST = 11.0, 11.0
METHODS = ("slab", "spheres", "gap", "balls")
_TOGETHER = 64  # queries that go down a tree together
_ROWS = 1 << 15  # windows verified at once
_FEW, _SLICE = 4, 8192  # queries for which no window is copied; values that stay near the processor
_SLACK = 1e-6
SHAPE = (
    "block bigint, windows int, series array<bigint>, starts array<int>, offsets array<int>, sizes array<int>, "
    "vals binary, places binary, feats binary, boxes binary, longest double"
)
OUT = "query_id bigint, series_id bigint, pos int, a double, b double, dist double"


def interleave(ranks: np.ndarray) -> np.ndarray:
    """Bits of all columns in turn, highest first: the place along a z-curve."""
    k = ranks.shape[1]
    bits = min(8, max(1, 62 // k))
    out = np.zeros(len(ranks), np.int64)
    for b in range(7, 7 - bits, -1):
        for j in range(min(k, 62)):
            out = (out << 1) | ((ranks[:, j] >> b) & 1)
    return out


def _window_sums(x: np.ndarray, n: int) -> np.ndarray:
    """Sums over n values from every place on (fewer at the end), by doubling."""
    out, at, power, step = np.zeros(len(x)), 0, x.copy(), 1
    while n:
        if n & 1:
            out[: len(x) - at] += power[at:]
            at += step
        n >>= 1
        if n:
            power[:-step] = power[:-step] + power[step:]
            step *= 2
    return out


def _levels(feats: np.ndarray, most: int) -> tuple[list[int], np.ndarray]:
    """Numbers of nodes per level from the leaves up, and the boxes of all levels, one after another."""
    lo, hi, sizes, boxes = feats, feats, [], []
    while True:
        groups = max(1, -(-len(lo) // most))
        first = (np.arange(groups) * len(lo)) // groups
        lo, hi = np.minimum.reduceat(lo, first), np.maximum.reduceat(hi, first)
        sizes.append(groups)
        boxes.append(np.hstack([lo, hi]))
        if groups <= most:
            return sizes, np.vstack(boxes)


def make_block(chunks: list[tuple[int, int, np.ndarray]], n: int, matrix: np.ndarray, most: int) -> list | None:
    """The columns of a block but its number; None if no window is whole."""
    offsets = np.concatenate([[0], np.cumsum([len(x) for _, _, x in chunks])])
    places, feats, longest = [], [], 0.0
    for (_, _, x), at in zip(chunks, offsets, strict=False):
        if len(x) < n:
            continue
        v = np.lib.stride_tricks.sliding_window_view(x, n)[:CHUNK]
        good = np.flatnonzero(~np.isnan(v).any(axis=1))
        v = v[good]
        tv = v - v.mean(axis=1)[:, None]
        places.append(good + at)
        feats.append(tv @ matrix.T)
        longest = max(longest, float(np.sqrt(np.einsum("ij,ij->i", tv, tv).max(initial=0))))
    if not sum(map(len, places)):
        return None
    place, f = np.concatenate(places), np.vstack(feats)
    ranks = np.argsort(np.argsort(f, axis=0, kind="stable"), axis=0, kind="stable") * 256 // len(f)
    order = np.argsort(interleave(ranks), kind="stable")
    place, f = place[order].astype(np.int32), f[order].astype(np.float32)
    sizes, boxes = _levels(f, most)
    vals = np.concatenate([x for _, _, x in chunks])
    return [len(f), [s for s, _, _ in chunks], [b for _, b, _ in chunks], offsets.tolist(), sizes, vals.tobytes(), place.tobytes(), f.tobytes(), boxes.tobytes(), longest]


def build_blocks(chunks: DataFrame, n: int, c: int = 3, reduce: str = "fourier", most: int = 20, size: int = BLOCK) -> DataFrame:
    """One row per block, from chunks (series_id, chunk_id, start_pos, vals)."""
    matrix = rows_of(n, c, reduce)

    def run(batches):
        held, many, number = [], 0, 0

        def out():
            row = make_block(held, n, matrix, most)
            if row is None:
                return []
            arrays = [pa.array([x], f) for x, f in zip([number, *row], KINDS, strict=True)]
            return [pa.RecordBatch.from_arrays(arrays, NAMES)]

        for batch in batches:
            ids, begins, lists = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)
            for i, (s, b) in enumerate(zip(ids, begins, strict=True)):
                x = lists[i].values.to_numpy(zero_copy_only=False).astype(float)
                held.append((s, b, x))
                many += max(0, len(x) - n + 1)
                if many >= size:
                    yield from out()
                    held, many, number = [], 0, number + 1
        if held:
            yield from out()

    spark = chunks.sparkSession
    parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = chunks.select(F.col("series_id").cast("bigint").alias("series_id"), "chunk_id", "start_pos", "vals").repartition(parts, "series_id", "chunk_id")
    rows = rows.sortWithinPartitions("series_id", "chunk_id").select("series_id", "start_pos", "vals")
    return rows.mapInArrow(run, SHAPE)


NAMES = [x.split()[0] for x in SHAPE.split(", ")]
KINDS = [
    {"bigint": pa.int64(), "int": pa.int32(), "double": pa.float64(), "binary": pa.binary(), "array<bigint>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32())}[x.split()[1]]
    for x in SHAPE.split(", ")
]


@dataclass
class Queries:
    """A set of prepared queries as arrays; ``low`` and ``high`` limit the scale."""

    ids: np.ndarray
    tu: np.ndarray
    uu: np.ndarray
    mu: np.ndarray
    eps: np.ndarray
    d: np.ndarray
    low: float = -np.inf
    high: float = np.inf

    @classmethod
    def batches(cls, prepared: DataFrame, k: int, low: float | None, high: float | None, most: int = QUERY_LIMIT):
        """The query set, of stated size, in turns of at most ``most`` rows."""
        rows = []

        def made():
            n = len(rows)
            cols = [np.array([r[j] for r in rows], float) for j in range(6)]
            return cls(
                np.array([r[0] for r in rows], np.int64), cols[1].reshape(n, -1), cols[2], cols[3], cols[4], cols[5].reshape(n, k),
                -np.inf if low is None else low, np.inf if high is None else high,
            )

        asked = prepared.select("query_id", "tu", "uu", "mu_u", "eps", F.array(*[f"d{i}" for i in range(1, k + 1)]))
        first = asked.limit(most + 1).collect()
        for r in first if len(first) <= most else settle(asked).toLocalIterator():
            rows.append(r)
            if len(rows) == most:
                yield made()
                rows = []
        if rows:
            yield made()


    def take(self, i: int) -> Queries:
        return Queries(*[x[i : i + 1] for x in (self.ids, self.tu, self.uu, self.mu, self.eps, self.d)], self.low, self.high)


class Block:
    def __init__(self, row: dict, n: int, k: int):
        self.n, self.k = n, k
        self.series, self.starts, self.offsets = (np.array(row[c], np.int64) for c in ("series", "starts", "offsets"))
        self.vals = np.frombuffer(row["vals"], float)
        self.places = np.frombuffer(row["places"], np.int32)
        self.feats = np.frombuffer(row["feats"], np.float32).reshape(-1, k)
        self.longest = row["longest"]
        boxes, at, self.boxes = np.frombuffer(row["boxes"], np.float32).reshape(-1, 2 * k), 0, []
        for size in row["sizes"]:
            self.boxes.append(boxes[at : at + size].astype(float))
            at += size
        self.windows = np.lib.stride_tricks.sliding_window_view(self.vals, n)

    def _tests(self, box: np.ndarray, d: np.ndarray, eps: np.ndarray, q: Queries, method: str) -> np.ndarray:
        """Which of the pairs (box, line) meet, the box grown by eps."""
        k = self.k
        lo, hi = box[:, :k], box[:, k:]
        pad = eps[:, None] + _SLACK * np.maximum(np.abs(lo), np.abs(hi)) + 1e-9 * self.longest
        if method == "balls":  # another bounding shape: the ball around the box, instead of the box
            mid, half = (box[:, :k] + box[:, k:]) / 2, (box[:, k:] - box[:, :k]) / 2
            dd = np.einsum("ij,ij->i", d, d)
            t = np.divide(np.einsum("ij,ij->i", mid, d), dd, out=np.zeros_like(dd), where=dd > 0)
            off = mid - t[:, None] * d
            return np.sqrt(np.einsum("ij,ij->i", off, off)) <= (np.sqrt(np.einsum("ij,ij->i", half, half)) + pad.max(axis=1)) * (1 + 1e-9)
        lo, hi = lo - pad, hi + pad
        hit, todo = np.zeros(len(box), bool), np.arange(len(box))
        if method == "spheres":
            mid, half = (lo + hi) / 2, (hi - lo) / 2
            dd = np.einsum("ij,ij->i", d, d)
            t = np.divide(np.einsum("ij,ij->i", mid, d), dd, out=np.zeros_like(dd), where=dd > 0)
            off = mid - t[:, None] * d
            gap2 = np.einsum("ij,ij->i", off, off)
            inner = half.min(axis=1)
            if q.low == -np.inf and q.high == np.inf:
                hit = gap2 <= inner * inner
            todo = np.flatnonzero(~hit & (gap2 <= np.einsum("ij,ij->i", half, half) * (1 + 1e-9)))
            lo, hi, d = lo[todo], hi[todo], d[todo]
        enter, leave = np.full(len(todo), q.low), np.full(len(todo), q.high)
        with np.errstate(divide="ignore", invalid="ignore"):
            for i in range(k):
                x, y, z = lo[:, i], hi[:, i], d[:, i]
                a, b = x / z, y / z
                flat = z == 0
                if flat.any():
                    inside = (x <= 0) & (y >= 0)
                    a = np.where(flat, np.where(inside, -np.inf, np.inf), a)
                    b = np.where(flat, np.where(inside, np.inf, np.inf), b)
                enter, leave = np.maximum(enter, np.minimum(a, b)), np.minimum(leave, np.maximum(a, b))
        hit[todo] = enter <= leave
        if method == "gap":
            met = np.flatnonzero(hit)
            hit[met] = line_box_gaps(box[met, :k], box[met, k:], d[met]) <= pad[met].max(axis=1, initial=0) * (1 + 1e-9)
        return hit

    def crossed(self, q: Queries, some: np.ndarray, method: str) -> tuple[np.ndarray, np.ndarray, int, int]:
        """(leaf, query) pairs that meet, how many pairs of boxes and queries were tested, and how many of all levels met."""
        if len(some) == 1 and q.d[some[0]].all():
            node, tested, met = self._crossed_by_one(q.d[some[0]], float(q.eps[some[0]]), q, method)
            return node, np.full(len(node), some[0]), tested, met
        top = len(self.boxes) - 1
        node, line, tested, met = np.repeat(np.arange(len(self.boxes[top])), len(some)), np.tile(some, len(self.boxes[top])), 0, 0
        for level in range(top, -1, -1):
            tested += len(node)
            ok = self._tests(self.boxes[level][node], q.d[line], q.eps[line], q, method)
            node, line = node[ok], line[ok]
            met += len(node)
            if level:
                node, line = self._children(node, line, len(self.boxes[level]), len(self.boxes[level - 1]))
        return node, line, tested, met

    @cached_property
    def _columns(self) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Of every level, lower and upper corners and the slack of each side, a row per dimension."""
        k = self.k
        levels = [np.ascontiguousarray(x.T) for x in self.boxes]
        return [(x[:k], x[k:], _SLACK * np.maximum(np.abs(x[:k]), np.abs(x[k:]))) for x in levels]

    def _crossed_by_one(self, d: np.ndarray, eps: float, q: Queries, method: str) -> tuple[np.ndarray, int, int]:
        """``crossed`` for one line that runs along no side: leaves, boxes tested, boxes met."""
        top, tested, met, z = len(self.boxes) - 1, 0, 0, d[:, None]
        node, dd = np.arange(len(self.boxes[top])), float(d @ d)
        for level in range(top, -1, -1):
            tested += len(node)
            lo, hi, slack = (x if len(node) == x.shape[1] else x[:, node] for x in self._columns[level])
            pad = eps + slack
            pad += 1e-9 * self.longest
            if method == "balls":
                mid, half = (lo + hi) / 2, (hi - lo) / 2
                off = mid - (d @ mid / dd) * z
                hit = np.sqrt(np.einsum("ij,ij->j", off, off)) <= (np.sqrt(np.einsum("ij,ij->j", half, half)) + pad.max(axis=0)) * (1 + 1e-9)
            else:
                low, high, sure, todo = lo - pad, hi + pad, None, None
                if method == "spheres":
                    mid, half = (low + high) / 2, (high - low) / 2
                    off = mid - (d @ mid / dd) * z
                    gap2, inner = np.einsum("ij,ij->j", off, off), half.min(axis=0)
                    sure = gap2 <= inner * inner if q.low == -np.inf and q.high == np.inf else np.zeros(len(node), bool)
                    todo = np.flatnonzero(~sure & (gap2 <= np.einsum("ij,ij->j", half, half) * (1 + 1e-9)))
                    low, high = low[:, todo], high[:, todo]
                low /= z
                high /= z
                enter = np.minimum(low, high).max(axis=0, initial=q.low)
                leave = np.maximum(low, high).min(axis=0, initial=q.high)
                hit = enter <= leave
                if method == "spheres":
                    sure[todo] = hit
                    hit = sure
                elif method == "gap":
                    some = np.flatnonzero(hit)
                    limit = pad[:, some].max(axis=0, initial=0) * (1 + 1e-9)
                    hit[some] = line_box_gaps(lo[:, some].T, hi[:, some].T, np.broadcast_to(d, (len(some), self.k)), enough=limit, span=(enter[some], leave[some])) <= limit
            node = node[hit]
            met += len(node)
            if level:
                node, _ = self._children(node, node, len(self.boxes[level]), len(self.boxes[level - 1]))
        return node, tested, met

    @staticmethod
    def _children(node, line, groups, below):
        first = node * below // groups
        many = (node + 1) * below // groups - first
        return np.repeat(first - np.cumsum(many) + many, many) + np.arange(many.sum()), np.repeat(line, many)

    def _fits(self, place: np.ndarray, line: np.ndarray, q: Queries, widen: float = 1e-9):
        """Verdict on the values: (place, line, a, b, dist) of the pairs that are near."""
        out = []
        for at in range(0, len(place), _ROWS):
            p, s = place[at : at + _ROWS], line[at : at + _ROWS]
            v = self.windows[p]
            mu = v.mean(axis=1)
            tv = v - mu[:, None]
            tu, uu = q.tu[s], q.uu[s]
            a = np.divide(np.einsum("ij,ij->i", tv, tu), uu, out=np.zeros(len(p)), where=uu > 0)
            res = tv - a[:, None] * tu
            dist = np.sqrt(np.einsum("ij,ij->i", res, res))
            ss = np.sqrt(np.einsum("ij,ij->i", tv, tv))
            ok = dist <= q.eps[s] + widen * np.maximum(1, ss)
            out.append((p[ok], s[ok], a[ok], (mu - a * q.mu[s])[ok], dist[ok]))
        return [np.concatenate([o[i] for o in out]) if out else np.zeros(0, np.int64 if i < 2 else float) for i in range(5)]

    def _product(self, q: Queries, some: np.ndarray):
        """Pairs of windows and queries that a matrix product does not rule out."""
        if len(some) <= _FEW:
            return self._run_through(q, some)
        places, lines = [], []
        for at in range(0, len(self.places), _ROWS):
            p = self.places[at : at + _ROWS]
            v = self.windows[p]
            tv = v - v.mean(axis=1)[:, None]
            ss2 = np.einsum("ij,ij->i", tv, tv)
            uu = q.uu[some]
            # What a query leaves of a window: ss2 - (tv tu)^2 / uu.
            unit = q.tu[some] / np.sqrt(np.where(uu > 0, uu, 1))[:, None] * (uu > 0)[:, None]
            share = tv @ unit.T
            share *= share
            limit = q.eps[some][None] + 1e-9 * np.maximum(1, np.sqrt(ss2))[:, None]
            i, k = np.nonzero(share >= (ss2 * (1 - 1e-9))[:, None] - limit * limit)
            places.append(p[i])
            lines.append(some[k])
        return np.concatenate(places), np.concatenate(lines)

    def _run_through(self, q: Queries, some: np.ndarray):
        """The same for few queries, on the values as they lie: no window is copied.

        A query without its mean gives the same product with a window as with the
        window without its mean.  Sums over windows are put together from sums over
        powers of two; what they lose by rounding, at most some 1e-12 of the squares,
        widens the test.
        """
        n, (x, whole), (i, j) = self.n, self._lying, np.indices((self.n, self.n))
        units = q.tu[some] / np.sqrt(np.where(q.uu[some] > 0, q.uu[some], 1))[:, None] * (q.uu[some] > 0)[:, None]
        units -= units.mean(axis=1)[:, None]
        parts = [(np.where(i >= j, u[i - j], 0.0), np.where(i < j, u[(i - j) % n], 0.0)) for u in units]
        places, lines, step = [], [], -(-_SLICE // n) * n
        for at in range(0, len(whole), step):
            v = x[at : at + step + n]
            sums, squares = _window_sums(v, n)[:-n], _window_sums(v * v, n)[:-n]
            sums *= sums
            # (eps + 1e-9 max(1, ss))^2 is at most eps^2 (1 + 1e-8) + 1e-8 (1 + ss^2).
            left = (squares - sums / n) * (1 - 2e-8) - 1e-12 * squares - 1e-8
            rows = v.reshape(-1, n)
            for s, (here, there) in zip(some, parts, strict=True):
                share = rows[:-1] @ here
                share += rows[1:] @ there
                share *= share
                share += float(q.eps[s]) ** 2 * (1 + 1e-8)
                p = np.flatnonzero(share.ravel() >= left)
                p = p[whole[at + p]]
                places.append(p + at)
                lines.append(np.full(len(p), s))
        return np.concatenate(places), np.concatenate(lines)

    @cached_property
    def _lying(self) -> tuple[np.ndarray, np.ndarray]:
        """The values without their mean, zero where there is none and behind the end, and the places that are windows."""
        n = self.n
        x, whole = np.zeros(-(-len(self.vals) // n) * n + n), np.zeros(-(-len(self.vals) // n) * n, bool)
        x[: len(self.vals)] = np.nan_to_num(self.vals - np.nanmean(self.vals))
        whole[self.places] = True
        return x, whole

    @cached_property
    def _wide(self) -> tuple[np.ndarray, np.ndarray, float, np.ndarray]:
        """Features in double precision, their squared lengths and the greatest slack, and the first entry of every leaf."""
        f = self.feats.astype(float)
        ff, leaves = np.einsum("ij,ij->i", f, f), len(self.boxes[0])
        return f, ff, _SLACK * float(np.sqrt(ff.max(initial=0))) + 1e-9 * max(1.0, self.longest), np.arange(leaves + 1) * len(f) // leaves

    def _entries(self, leaf: np.ndarray, line: np.ndarray, q: Queries):
        """Entries of crossed leaves whose feature vector is near the query's line.

        A query that crosses many leaves takes the products of all entries with its
        direction at once, which leaves few to be looked at.
        """
        leaves, order = len(self.boxes[0]), np.argsort(line, kind="stable")
        lines, at = np.unique(line[order], return_index=True)
        places, found = [], []
        for s, some in zip(lines, np.split(leaf[order], at[1:]), strict=True) if len(lines) else ():
            if len(some) * 8 < leaves:
                e, gap = self._gaps(self._children(some, some, leaves, len(self.places))[0], q.d[s])
                e = e[gap <= q.eps[s] * (1 + 1e-9)]
            else:
                e, gap, of = self.near(q.d[s], q.eps[s])
                crossed = np.zeros(leaves, bool)
                crossed[some] = True
                e = e[crossed[of] & (gap <= q.eps[s] * (1 + 1e-9))]
            places.append(self.places[e])
            found.append(np.full(len(e), s))
        return np.concatenate([np.zeros(0, np.int32), *places]), np.concatenate([np.zeros(0, np.int64), *found])

    def _gaps(self, e: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The entries, and how far their feature vectors are from a line, less the slack."""
        feats, ff, _, _ = self._wide
        f, dd = feats[e], float(d @ d)
        off = f - (f @ d / dd if dd > 0 else np.zeros(len(e)))[:, None] * d
        return e, np.sqrt(np.einsum("ij,ij->i", off, off)) - (_SLACK * np.sqrt(ff[e]) + 1e-9 * max(1.0, self.longest))

    def near(self, d: np.ndarray, eps: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of all entries that can be within eps of a line: their numbers, their gaps less the slack, and their leaves."""
        feats, ff, slack, first = self._wide
        dd = float(d @ d)
        along = feats @ (d / np.sqrt(dd) if dd > 0 else d)
        along *= along
        along += (eps * (1 + 1e-6) + 2 * slack) ** 2
        e, gap = self._gaps(np.flatnonzero(along >= ff), d)
        return e, gap, np.searchsorted(first, e, side="right") - 1

    def search(self, q: Queries, method: str = "slab", product: bool | None = None):
        """(place, query, a, b, dist) of all windows that are near; ``product`` forces the matrix product on all queries, or on none."""
        found = []
        for at in range(0, len(q.ids), _TOGETHER):
            some = np.arange(at, min(at + _TOGETHER, len(q.ids)))
            leaf, line, *_ = self.crossed(q, some, method)
            wide = np.full(len(some), bool(product))
            if product is None:
                share = np.bincount(line - at, minlength=len(some)) / len(self.boxes[0])
                order = np.argsort(-share, kind="stable")
                gain = np.cumsum(ENTRY_COST * share[order] - 1) - WINDOW_COST
                wide[order[: int(gain.argmax()) + 1]] = gain.max() > 0
            few = ~wide[line - at]
            found.append(self._fits(*self._entries(leaf[few], line[few], q), q))
            if wide.any():
                found.append(self._fits(*self._product(q, some[wide]), q))
        return [np.concatenate([f[i] for f in found]) for i in range(5)]

    def nearest(self, q: Queries, k: int):
        """For every query, windows of the leaves whose boxes' middles lie nearest to its line: (query, dist) of the k best."""
        lo, hi = self.boxes[0][:, : self.k], self.boxes[0][:, self.k :]
        mid, out = (lo + hi) / 2, ([], [])
        size = np.sqrt(np.einsum("ij,ij->i", mid, mid))
        need = max(2, -(-2 * k * len(lo) // max(1, len(self.places))))
        for s in range(len(q.ids)):
            dd = q.d[s] @ q.d[s]
            along = mid @ q.d[s] / np.sqrt(dd) if dd > 0 else np.zeros(len(mid))
            gap = size * size - along * along
            leaves = np.argpartition(gap, min(need, len(gap)) - 1)[:need]
            entry, line = self._children(leaves, np.full(len(leaves), s), len(lo), len(self.places))
            dist = np.sort(self._fits(self.places[entry], line, q)[4])[:k]
            out[0].append(np.full(len(dist), q.ids[s]))
            out[1].append(dist)
        return np.concatenate(out[0]), np.concatenate(out[1])

    def named(self, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        chunk = np.searchsorted(self.offsets, place, side="right") - 1
        return self.series[chunk], self.starts[chunk] + place - self.offsets[chunk]

    def pages(self, place: np.ndarray) -> int:
        """How many pages of values hold the places; a chunk is of one series and holds few pages."""
        chunk = np.searchsorted(self.offsets, place, side="right") - 1
        pos = self.starts[chunk] + place - self.offsets[chunk]
        return len(np.unique(chunk << 32 | pos // CHUNK))


def line_box_gaps(lo: np.ndarray, hi: np.ndarray, d: np.ndarray, rounds: int = 200, enough: np.ndarray | None = None, span: tuple | None = None) -> np.ndarray:
    """True distances of lines t d through the origin and boxes.

    The square of the distance is convex in t and its slope is piecewise linear, so
    that a few Newton steps end at the least; steps that leave the bracket halve it.
    With ``enough`` it ends as soon as the distance is known to be more than that, or
    no more; what comes back is a bound on the same side.  ``span`` are the t of
    which it is known that all others are farther away than ``enough``.
    """
    size = np.sqrt(np.einsum("ij,ij->i", d, d))
    unit = d / np.where(size > 0, size, 1)[:, None]
    reach = np.sqrt(np.einsum("ij,ij->i", lo, lo)) + np.sqrt(np.einsum("ij,ij->i", hi, hi)) + 1
    best, todo = np.full(len(d), np.inf), np.arange(len(d))
    a, b, t = -reach, reach.copy(), np.einsum("ij,ij->i", (lo + hi) / 2, unit)
    if span is not None:
        a, b = np.maximum(a, span[0] * size), np.minimum(b, span[1] * size)
        t = np.clip(t, a, b)
    most = None if enough is None else enough * enough
    for _ in range(rounds):
        off = t[:, None] * unit
        off -= np.clip(off, lo, hi)
        far = np.einsum("ij,ij->i", off, off)
        best[todo] = np.minimum(best[todo], far)
        slope, bend = np.einsum("ij,ij->i", off, unit), np.einsum("ij,ij->i", unit * unit, (off != 0).astype(float))
        a, b = np.where(slope < 0, t, a), np.where(slope > 0, t, b)
        step = t - np.divide(slope, bend, out=np.zeros_like(t), where=bend > 0)
        go = (np.abs(slope) > 1e-15 * reach) & (b - a > 1e-15 * reach) & (step != t)
        if most is not None:  # a convex function lies above its tangents
            go &= (best[todo] > most[todo]) & (far - 2 * np.maximum(slope * (t - a), slope * (t - b)) <= most[todo] * (1 + 1e-9))
        if not go.any():
            break
        t = np.where((step > a) & (step < b), step, (a + b) / 2)
        if not go.all():
            todo, lo, hi, unit, reach, a, b, t = (x[go] for x in (todo, lo, hi, unit, reach, a, b, t))
    return np.sqrt(best)


def _each(batches, n: int, k: int):
    for batch in batches:
        cols = {c: batch.column(i) for i, c in enumerate(NAMES)}
        for i in range(batch.num_rows):
            yield Block({c: v[i].as_py() if c not in ("vals", "places", "feats", "boxes") else v[i].as_buffer() for c, v in cols.items()}, n, k)


def _per_block(blocks: DataFrame, prepared: DataFrame, k: int, shape: str, work, low=None, high=None) -> DataFrame:
    """``work(block, queries)`` gives the columns of ``shape``; the query set goes to all tasks, in turns if it is large."""
    sc, out = blocks.sparkSession.sparkContext, None
    names = [x.split()[0] for x in shape.split(", ")]
    kinds = [{"bigint": pa.int64(), "int": pa.int32(), "double": pa.float64()}[x.split()[1]] for x in shape.split(", ")]
    for q in Queries.batches(prepared, k, low, high):
        held = sc.broadcast(q)

        def run(batches, held=held, n=q.tu.shape[1]):
            for block in _each(batches, n, k):
                cols = work(block, held.value)
                yield pa.RecordBatch.from_arrays([pa.array(x.astype(t.to_pandas_dtype())) for x, t in zip(cols, kinds, strict=True)], names)

        part = blocks.mapInArrow(run, shape)
        out = part if out is None else out.unionByName(part)
    return blocks.sparkSession.createDataFrame([], shape) if out is None else out


def search_blocks(blocks: DataFrame, prepared: DataFrame, k: int, method: str = "slab", low: float | None = None, high: float | None = None) -> DataFrame:
    """All windows within eps of some scaled and shifted query; ``low`` and ``high`` prune by scale."""
    if method not in METHODS:
        raise ValueError(method)

    def work(block, q):
        place, line, a, b, dist = block.search(q, method)
        series, pos = block.named(place)
        return q.ids[line], series, pos, a, b, dist

    return _per_block(blocks, prepared, k, OUT, work, low, high)


def nearest_bounds(blocks: DataFrame, prepared: DataFrame, k: int, top: int) -> DataFrame:
    """(query_id, dist): the ``top`` best errors of a few leaves of every block; the ``top``-th of all bounds the true one."""
    return _per_block(blocks, prepared.withColumn("eps", F.lit(float("inf"))), k, "query_id bigint, dist double", lambda block, q: block.nearest(q, top))


def search_cpu(blocks: DataFrame, prepared: DataFrame, k: int, method: str) -> DataFrame:
    """(query_id, cpu_s, matches): CPU seconds of every query on its own, over all blocks.

    ``method`` is ``scan`` (all windows of a block by a product), ``chooser`` (as
    ``search_blocks`` does it) or a test of the tree, without the switch to a product.
    """

    def work(block, q):
        seconds, matches = np.zeros(len(q.ids)), np.zeros(len(q.ids), np.int64)
        for s in range(len(q.ids)):
            one = q.take(s)
            begin = time.process_time()
            if method == "scan":
                found = block._fits(*block._product(one, np.array([0])), one)
            else:
                found = block.search(one) if method == "chooser" else block.search(one, method, False)
            seconds[s], matches[s] = time.process_time() - begin, len(found[0])
        return q.ids, seconds, matches

    rows = _per_block(blocks, prepared, k, "query_id bigint, cpu_s double, matches bigint", work)
    return rows.groupBy("query_id").agg(F.sum("cpu_s").alias("cpu_s"), F.sum("matches").alias("matches"))


COSTS = ("boxes", "index_pages", "leaves", "candidates", "data_pages")


def costs(blocks: DataFrame, prepared: DataFrame, k: int, method: str = "slab") -> DataFrame:
    """Per query, over all blocks: boxes tested, nodes read (a page each: the root of a block and what is crossed), leaves, entries near the line, and pages of values that hold them."""

    def work(block, q):
        out = np.zeros((len(COSTS), len(q.ids)), np.int64)
        lines, of = np.unique(q.d, axis=0, return_inverse=True)
        for k, d in enumerate(lines):  # queries of one line have its entries in common
            some = np.flatnonzero(of.ravel() == k)
            entry, gap, under = block.near(d, float(q.eps[some].max()))
            for s in some:
                leaf, _, tested, met = block.crossed(q, np.array([s]), method)
                crossed = np.zeros(len(block.boxes[0]), bool)
                crossed[leaf] = True
                place = block.places[entry[crossed[under] & (gap <= q.eps[s] * (1 + 1e-9))]]
                out[:, s] = tested, met + 1, len(leaf), len(place), block.pages(place)
        return q.ids, *out

    rows = _per_block(blocks, prepared, k, "query_id bigint, " + ", ".join(f"{c} bigint" for c in COSTS), work)
    return rows.groupBy("query_id").agg(*[F.sum(c).alias(c) for c in COSTS])
