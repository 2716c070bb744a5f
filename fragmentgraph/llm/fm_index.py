"""A compressed FM-index over integer symbols, searched for many patterns at once.

The Burrows-Wheeler transform is held in a wavelet matrix: one packed bit
vector per level with a rank sample every 64 bits.  Suffixes are ordered by
their first ``depth`` symbols, which is all that patterns of that length need.
"""

from __future__ import annotations

import numpy as np


def bounded_suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Positions ordered by the next ``depth`` symbols (prefix doubling)."""
    n = len(text)
    rank = text.astype(np.int64)
    order = np.argsort(rank)
    done = 1
    while done < depth:
        nxt = np.zeros(n, np.int64)
        nxt[: max(0, n - done)] = rank[done:] + 1
        key = rank * (int(rank.max(initial=0)) + 2) + nxt
        order = np.argsort(key)
        k = key[order]
        new = np.ones(n, bool)
        new[1:] = k[1:] != k[:-1]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(new) - 1
        done *= 2
        if new.all():
            break
    return order


#: The k low bits.
_LOW = (np.uint64(1) << np.arange(64, dtype=np.uint64)) - np.uint64(1)


class BitVector:
    def __init__(self, bits: np.ndarray):
        n = len(bits)
        padded = np.zeros((n // 64 + 1) * 64, np.uint8)
        padded[:n] = bits
        self.words = np.packbits(padded, bitorder="little").view("<u8")
        self.before = np.zeros(len(self.words) + 1, np.int32)
        np.cumsum(np.bitwise_count(self.words), out=self.before[1:])

    def rank(self, i: np.ndarray) -> np.ndarray:
        """Ones before each position."""
        w = i >> 6
        return self.before[w] + np.bitwise_count(self.words[w] & _LOW[i & 63])


class FmIndex:
    """``text`` holds symbols >= 1 with 0 as separator; ``weight`` counts each position."""

    def __init__(self, text: np.ndarray, weight: np.ndarray, depth: int):
        text = np.append(text, 0).astype(np.int64)
        self.n, self.sigma = len(text), int(text.max(initial=0)) + 1
        sa = bounded_suffix_array(text, depth)
        self.weights = np.zeros(self.n + 1, np.int64)
        np.cumsum(np.append(weight, 0)[sa], out=self.weights[1:])
        counts = np.bincount(text, minlength=self.sigma)
        self.first = np.concatenate(([0], np.cumsum(counts)))
        cur = text[sa - 1]
        self.levels: list[BitVector] = []
        self.zeros: list[int] = []
        self.bits = max(1, int(self.sigma - 1).bit_length())
        for level in range(self.bits - 1, -1, -1):
            bit = (cur >> level) & 1
            self.levels.append(BitVector(bit))
            self.zeros.append(int(self.n - bit.sum()))
            cur = np.concatenate((cur[bit == 0], cur[bit == 1]))
        self.base = self._descend(np.arange(self.sigma), np.zeros(self.sigma, np.int64))

    def _descend(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        for k, (vector, zeros) in enumerate(zip(self.levels, self.zeros, strict=True)):
            ones = vector.rank(i)
            i = np.where((symbol >> (self.bits - 1 - k)) & 1, zeros + ones, i - ones)
        return i

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Intervals of ``symbol + pattern`` from those of ``pattern``."""
        shift = self.first[symbol] - self.base[symbol]
        both = self._descend(np.concatenate((symbol, symbol)), np.concatenate((lo, hi)))
        return shift + both[: len(lo)], shift + both[len(lo) :]

    def weight(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        return self.weights[np.maximum(hi, lo)] - self.weights[lo]

    def matched(self, text: np.ndarray, end: np.ndarray, limit: np.ndarray | int, least: int = 2) -> np.ndarray:
        """Matching statistics of the positions before each ``end``.

        The length, up to ``limit``, of the longest pattern ending there whose
        occurrences weigh ``least`` or more.
        """
        out = np.zeros(len(end), np.int64)
        limit = np.broadcast_to(limit, len(end))
        live = np.arange(len(end))
        lo, hi = np.zeros(len(end), np.int64), np.full(len(end), self.n, np.int64)
        k = 0
        while len(live):
            k += 1
            lo, hi = self.extend(text[end[live] - k], lo, hi)
            ok = self.weight(lo, hi) >= least
            out[live[ok]] = k
            ok &= limit[live] > k
            live, lo, hi = live[ok], lo[ok], hi[ok]
        return out
