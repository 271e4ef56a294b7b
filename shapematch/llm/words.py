"""Words of many texts at once, as numpy arrays over their UTF-8 bytes.

The separators are ASCII, so cutting bytes and cutting characters agree.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa

PIECE = 4 << 20
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_S = np.uint64(33)
LONG = 64


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    h = h ^ (h >> _S)
    h = h * _M1
    h = h ^ (h >> _S)
    h = h * _M2
    return h ^ (h >> _S)


def text_pieces(column: pa.Array, most: int = PIECE):
    """Yields (first row, bytes, offsets) for runs of rows with about ``most`` bytes; nulls are empty."""
    column = column.cast(pa.large_string()).fill_null("")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    row = 0
    while row < len(column):
        end = int(np.searchsorted(offsets, offsets[row] + most, side="right")) - 1
        end = min(max(end, row + 1), len(column))
        yield row, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def cut(data: np.ndarray, offsets: np.ndarray):
    """Starts and ends of all words in the bytes, and how many words come before each text (and the total)."""
    if len(data) == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    word = ~_SPACE[data]
    before = np.empty_like(word)
    before[0] = False
    before[1:] = word[:-1]
    edges = offsets[(offsets > 0) & (offsets < len(data))]
    before[edges] = False
    starts = np.flatnonzero(word & ~before)
    after = np.empty_like(word)
    after[-1] = False
    after[:-1] = word[1:]
    after[edges - 1] = False
    ends = np.flatnonzero(word & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool = False) -> np.ndarray:
    """A 64-bit hash of every word; ``fold`` takes A-Z as a-z."""
    if fold:
        data = _LOWER[data]
    n = len(starts)
    room = np.zeros(len(data) + 8, np.uint8)
    room[: len(data)] = data
    eight = np.lib.stride_tricks.as_strided(room[:1].view(np.uint8), (len(data) + 1, 8), (1, 1))
    size = ends - starts
    out = size.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    todo = np.arange(n)
    at = 0
    while len(todo) and at < LONG:
        left = size[todo] - at
        lanes = eight[starts[todo] + at].copy().view(np.uint64)[:, 0]
        short = left < 8
        keep = np.uint64(0xFFFFFFFFFFFFFFFF) >> ((8 - np.minimum(left, 8)).astype(np.uint64) * np.uint64(8))
        lanes = np.where(short, lanes & keep, lanes)
        out[todo] = mix(out[todo] ^ lanes) + np.uint64(at + 1)
        at += 8
        todo = todo[left > 8]
    for i in todo:  # the rest of very long words
        rest = hashlib.blake2b(room[starts[i] + LONG : ends[i]].tobytes(), digest_size=8).digest()
        out[i] = mix(out[i : i + 1] ^ np.frombuffer(rest, np.uint64))[0]
    return out


_POWERS: dict[int, np.ndarray] = {}


def windows(words: np.ndarray, k: int, seed: int) -> np.ndarray:
    """A 64-bit hash of every run of k consecutive entries (n - k + 1 of them)."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    factor = (seed * 2 + 0x9E3779B97F4A7C15) | 1
    out = np.zeros(n, np.uint64)
    # Binary powers of k: runs of 1, 2, 4, ... entries, put together as k asks for.
    run, size, done, f = words + np.uint64(seed), 1, 0, factor
    while True:
        if k & size:
            part = run[done : done + n]
            out = out * np.uint64(pow(factor, size, 1 << 64)) + part
            done += size
        if size * 2 > k:
            return mix(out)
        run = run[:-size] * np.uint64(f) + run[size:]
        f = f * f % (1 << 64)
        size *= 2
