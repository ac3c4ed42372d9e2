"""Vectorised word splitting and hashing of Arrow text columns.

Words are maximal runs of bytes other than 0x20 and 0x09-0x0D.  Those separators are
ASCII, so splitting UTF-8 bytes equals splitting code points.  Hashes are 64 bits and
depend on content alone, never on the process, so every executor agrees on them.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
#: Bytes of text handled at once; the temporaries take about forty times as much.
CHUNK_BYTES = 1 << 20

_U = np.uint64


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser over 64 bits (two multiply-xorshift rounds)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> _U(32)
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    return x


_BYTE = mix64(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15))
_BASE = 0x5851F42D4C957F2D
_POWERS = np.ones(1, dtype=np.uint64)


def _powers(n: int) -> np.ndarray:
    global _POWERS
    if len(_POWERS) < n:
        step = np.full(max(n, 256), _BASE, dtype=np.uint64)
        step[0] = 1
        _POWERS = np.cumprod(step)
    return _POWERS


@dataclass
class Words:
    """Words of a run of documents. Document d has words first[d]:first[d + 1]."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray
    hashes: np.ndarray

    def grams(self, k: int) -> np.ndarray:
        """A hash for each k consecutive words, indexed by the first; windows that leave
        their document are in it too (see ``inside``)."""
        return gram_hashes(self.hashes, k)

    def inside(self, k: int) -> np.ndarray:
        """Whether the k words from each word on lie in one document."""
        n = len(self.starts)
        end = np.repeat(self.first[1:], np.diff(self.first))
        return np.arange(n) + k <= end


def gram_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of k consecutive items by doubling; positions past len - k hold no window."""
    n = len(h)
    out, done, power, width = None, 0, h, 1
    while True:
        if k & width:
            if out is None:
                out, done = power.copy(), width
            else:
                nxt = np.zeros(n, dtype=np.uint64)
                if done < n:
                    nxt[: n - done] = power[done:]
                out = mix64(out * _U(0x9FB21C651E98DF25) + nxt)
                done += width
        if done == k:
            return out
        nxt = np.zeros(n, dtype=np.uint64)
        if width < n:
            nxt[: n - width] = power[width:]
        power = mix64(power * _U(0xA24BAED4963EE407) + nxt)
        width *= 2


def words_of(data: np.ndarray, bounds: np.ndarray, lower: bool = False) -> Words:
    """data: UTF-8 bytes of adjacent documents; bounds: their ends, 0 first."""
    if lower:
        data = LOWER[data]
    n = len(data)
    ink = ~SPACE[data]
    gap_before = np.ones(n + 1, dtype=bool)
    gap_before[1:] = ~np.append(ink, False)[:-1] if n else True
    gap_before[bounds] = True
    starts = np.flatnonzero(ink & gap_before[:n])
    gap_after = np.append(~ink[1:], True) if n else np.zeros(0, dtype=bool)
    inner = bounds[(bounds > 0)] - 1
    gap_after[inner] = True
    ends = np.flatnonzero(ink & gap_after) + 1
    first = np.searchsorted(starts, bounds)
    lens = ends - starts
    hashes = np.zeros(len(starts), dtype=np.uint64)
    if len(starts):
        at = np.cumsum(lens) - lens
        inked = data[ink]
        where = np.arange(len(inked)) - np.repeat(at, lens)
        hashes = mix64(np.add.reduceat(_BYTE[inked] * _powers(int(lens.max()))[where], at) + lens.astype(np.uint64))
    return Words(data, starts, ends, first, hashes)


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and bounds (first 0) of a string column; a null is empty."""
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return np.zeros(0, dtype=np.uint8), np.zeros(1, dtype=np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def word_chunks(column: pa.Array, lower: bool = False, size: int = CHUNK_BYTES) -> Iterator[tuple[int, int, Words]]:
    """(first row, row after the last, words) of whole documents, about ``size`` bytes at once."""
    data, bounds = text_buffers(column)
    n, a = len(bounds) - 1, 0
    while a < n:
        b = max(a + 1, int(np.searchsorted(bounds, bounds[a] + size, side="right")) - 1)
        yield a, b, words_of(data[bounds[a] : bounds[b]], bounds[a : b + 1] - bounds[a], lower)
        a = b


def signed(x: np.ndarray) -> np.ndarray:
    """As Spark's bigint."""
    return x.view(np.int64) if x.dtype == np.uint64 else x.astype(np.int64)
