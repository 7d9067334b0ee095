"""Vectorised words over Arrow string buffers.

A word is a maximal run of bytes outside 0x20 and 0x09-0x0D, which is the pattern
``[^\\x20\\x09-\\x0D]+`` on UTF-8 text.  All functions work on the concatenated bytes
of several rows and never look across a row's end.  Digests are polynomial sums over
2^64 followed by a finaliser, so a digest of any run of words costs three array steps.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(9, 14)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_U = np.uint64
_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
_powers: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """The 64-bit finaliser of the public splitmix generator."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTES = [mix(np.arange(1, 257, dtype=_U) * _U(b)) for b in _BASES]


def _power(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base^0..base^n and its inverses, modulo 2^64."""
    size = 1 << max(16, int(n).bit_length())
    if (base, size) not in _powers:
        for key in [k for k in _powers if k[0] == base]:
            del _powers[key]
        up, down = np.full(size, base, _U), np.full(size, pow(base, -1, 1 << 64), _U)
        up[0] = down[0] = 1
        _powers[base, size] = np.cumprod(up), np.cumprod(down)
    return _powers[base, size]


def _spans(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, base: int) -> np.ndarray:
    """Digest of values[s:e] for each span; equal for equal content wherever it stands."""
    up, down = _power(base, len(values) + 1)
    sums = np.zeros(len(values) + 1, _U)
    np.cumsum(values * up[: len(values)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(_U))


class Words:
    """Words of some rows: starts, ends (byte offsets) and first (word number at each row's start)."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets = data, offsets
        n = len(data)
        inside = ~SPACE[data]
        edge = np.zeros(n + 1, bool)
        edge[offsets] = True
        before = np.zeros(n + 1, bool)
        before[1:] = inside
        after = np.zeros(n + 1, bool)
        after[:n] = inside
        self.starts = np.flatnonzero(after & (~before | edge))
        self.ends = np.flatnonzero(before & (~after | edge))
        self.first = np.searchsorted(self.starts, offsets)
        self.rows = len(offsets) - 1

    def digests(self, lower: bool = False, family: int = 0) -> np.ndarray:
        data = LOWER[self.data] if lower else self.data
        return _spans(_BYTES[family][data], self.starts, self.ends, _BASES[family])

    def runs(self, digests: np.ndarray, k: int, family: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """Digests of k consecutive words, and the row-wise bounds of the valid ones.

        The i-th result belongs to the run that starts at word ``at[i]``.
        """
        counts = np.maximum(np.diff(self.first) - k + 1, 0)
        bounds = np.concatenate([[0], np.cumsum(counts)])
        at = np.arange(bounds[-1]) + np.repeat(self.first[:-1] - bounds[:-1], counts)
        self.at = at
        return _spans(digests, at, at + k, _BASES[family]), bounds


def text_chunks(column: pa.Array, limit: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of about ``limit`` bytes each; one row is never split. Null: empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    _, off, data = column.buffers()
    n = len(column)
    if not n:
        return
    off = np.frombuffer(off, kind)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + limit, side="right")) - 1)
        yield i, j, data[off[i] : off[j]], off[i : j + 1] - off[i]
        i = j


def row_texts(data: np.ndarray, offsets: np.ndarray) -> Iterator[bytes]:
    whole = data.tobytes()
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        yield whole[a:b]
