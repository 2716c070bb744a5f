"""Vectorised word splitting and 64-bit word hashes over Arrow text columns.

Words are maximal runs of bytes that a 256-entry table does not map to zero;
the table may also fold case.  All separators used here are ASCII, so UTF-8
sequences are never cut.  Hashes are polynomial over the mapped bytes, mixed;
they are the same in every process.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_BASE_INV = np.uint64(pow(int(_BASE), -1, 1 << 64))
_pow = np.ones(1, np.uint64)
_inv = np.ones(1, np.uint64)


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _pow, _inv
    if len(_pow) < n:
        size = max(n, 1 << 16)
        _pow = np.full(size, _BASE, np.uint64)
        _inv = np.full(size, _BASE_INV, np.uint64)
        _pow[0] = _inv[0] = 1
        _pow = np.multiply.accumulate(_pow)
        _inv = np.multiply.accumulate(_inv)
    return _pow, _inv


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser; bijective."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


#: Stands for a zero byte that is no separator; UTF-8 has no such byte.
ZERO = 255


def separators(seps: bytes, lower: bool) -> np.ndarray:
    """Byte table: zero for separators, else the byte (``ZERO`` for 0), A-Z folded if ``lower``."""
    t = np.arange(256, dtype=np.uint8)
    t[0] = ZERO
    if lower:
        t[65:91] += 32
    t[list(seps)] = 0
    return t


#: Words of the contracts: white space only ...
SPACE = bytes([0x20, *range(0x09, 0x0E)])
PLAIN = separators(SPACE, False)
FOLDED = separators(SPACE, True)
#: ... and everything in ASCII that is no letter or digit.
ALNUM = separators(bytes([*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)]), True)


@dataclass
class Words:
    """Words of consecutive rows; ``first[i]:first[i + 1]`` are row i's."""

    lo: int
    hi: int
    data: np.ndarray  # mapped bytes of the rows
    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    first: np.ndarray

    def raw(self) -> bytes:
        """The mapped bytes, with zero bytes of the texts restored."""
        return self.data.tobytes().replace(b"\xff", b"\0")

    def hashes(self, block: int = 1 << 20) -> np.ndarray:
        out = np.empty(len(self.start), np.uint64)
        i = 0
        while i < len(out):
            j = max(i + 1, int(np.searchsorted(self.end, self.start[i] + block, "right")))
            a, b = int(self.start[i]), int(self.end[j - 1])
            p, q = _tables(b - a + 1)
            c = np.zeros(b - a + 1, np.uint64)
            np.cumsum(self.data[a:b].astype(np.uint64) * p[: b - a], out=c[1:])
            s = self.start[i:j] - a
            out[i:j] = (c[self.end[i:j] - a] - c[s]) * q[s]
            i = j
        return mix(out)


def word_blocks(column: pa.Array, table: np.ndarray, target: int = 2 << 20) -> Iterator[Words]:
    """Words of a text column in blocks of whole rows of about ``target`` bytes.

    A null counts as an empty text.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).fill_null(b"")
    n = len(column)
    if not n:
        return
    kind = np.int64 if pa.types.is_large_binary(column.type) else np.int32
    _, offs, body = column.buffers()
    offs = np.frombuffer(offs, kind)[column.offset : column.offset + n + 1].astype(np.int64)
    body = np.frombuffer(body, np.uint8) if body is not None and body.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + target, "right")) - 1)
        data = table[body[offs[lo] : offs[hi]]]
        edges = offs[lo : hi + 1] - offs[lo]
        word = data != 0
        begins, ends = word.copy(), word.copy()
        begins[1:] &= ~word[:-1]
        ends[:-1] &= ~word[1:]
        inner = edges[1:-1]
        inner = inner[(inner > 0) & (inner < len(data))]
        begins[inner] = word[inner]
        ends[inner - 1] = word[inner - 1]
        start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        first = np.searchsorted(start, edges)
        row = np.repeat(np.arange(hi - lo), np.diff(first))
        yield Words(lo, hi, data, start, end, row, first)
        lo = hi


def binary_column(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """Slices ``values[bounds[i]:bounds[i + 1]]`` as one binary column."""
    width = values.dtype.itemsize
    return pa.Array.from_buffers(
        pa.binary(), len(bounds) - 1, [None, pa.py_buffer((bounds * width).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(values))]
    )
