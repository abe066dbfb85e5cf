"""A compact n-gram trie that is searched as it is stored: Elias-Fano levels, monotone pointers, quantised values.

The first level holds the sorted ids of contexts. Each further level holds, for every entry
of the level before, the sorted ids of its successors; numbered as (entry, id) they are one
monotone sequence over the whole level. Of each sequence, an Elias-Fano code keeps the low
bytes as they are and the high parts in unary. On a further level the high part is the entry
itself, so that the unary bits are the level's monotone pointers, and a successor is searched
among the low bytes between two of them, relative to its context.

A trie is one buffer, which may be a mapped file. Searches select in the unary bits and
compare low bytes in place; the values themselves are never decoded.
"""

from __future__ import annotations

import numpy as np

#: Codes per decade of a probability in one byte and in two; code 0 means absent.
STEP, FINE, LOWEST = 32.0, 8192.0, -7.9


def quantised(log10: np.ndarray) -> np.ndarray:
    """Codes 1 to 255 of log10 probabilities from 0 down to ``LOWEST``."""
    return (1 + np.rint(np.clip(-np.asarray(log10, float), 0, -LOWEST) * STEP)).astype(np.uint8)


def restored(code: np.ndarray) -> np.ndarray:
    """Probabilities of codes; 0 of code 0."""
    table = np.concatenate([[0.0], 10.0 ** (-np.arange(255) / STEP)])
    return table[code]


def fine(log10: np.ndarray) -> np.ndarray:
    """Codes in two bytes, within 0.02 per cent."""
    return (1 + np.rint(np.clip(-np.asarray(log10, float), 0, -LOWEST) * FINE)).astype(np.uint16)


def fine_restored(code: np.ndarray) -> np.ndarray:
    code = np.asarray(code)
    return np.where(code > 0, 10.0 ** ((1.0 - code) / FINE), 0.0)


class EliasFano:
    """A non-decreasing sequence of uint64 values above ``base``: low bytes, and the high parts in unary bits.

    A one stands for a value, a zero closes a high part.
    """

    def __init__(self, n: int, base: int, low: np.ndarray, high: np.ndarray):
        self.n, self.base, self.low, self.high = n, base, low, high
        self._closed: np.ndarray | None = None

    @classmethod
    def encode(cls, values: np.ndarray, width: int | None = None, base: int | None = None) -> EliasFano:
        """``width``: low bytes of a value; by default those that take the least room."""
        v = np.asarray(values, np.uint64)
        n = len(v)
        base = (int(v[0]) if n else 0) if base is None else base
        v = v - np.uint64(base)
        top = int(v[-1]) if n else 0
        if width is None:
            width = min(range(8), key=lambda w: 8 * w * n + (top >> 8 * w))
        low = np.ascontiguousarray(v).astype("<u8", copy=False).view(np.uint8).reshape(n, 8)[:, :width]
        part = (v >> np.uint64(8 * width)).astype(np.int64)
        unary = np.zeros(n + (top >> 8 * width) + 1, np.uint8)
        unary[part + np.arange(n)] = 1
        return cls(n, base, np.ascontiguousarray(low), np.packbits(unary, bitorder="little"))

    @property
    def width(self) -> int:
        return self.low.shape[1]

    def closed(self) -> np.ndarray:
        """Select in the unary bits: where each high part ends, as a number of values."""
        if self._closed is None:
            zero = np.flatnonzero(np.unpackbits(self.high, bitorder="little") == 0)
            self._closed = (zero - np.arange(len(zero))).clip(max=self.n)
        return self._closed

    def _low(self, at: np.ndarray) -> np.ndarray:
        out = np.zeros((len(at), 8), np.uint8)
        out[:, : self.width] = self.low[at]
        return out.view("<u8").ravel()

    def decode(self) -> np.ndarray:
        ends = self.closed()
        part = np.searchsorted(ends, np.arange(self.n), side="right").astype(np.uint64)
        return (part << np.uint64(8 * self.width)) + self._low(np.arange(self.n)) + np.uint64(self.base)

    def find(self, values: np.ndarray) -> np.ndarray:
        """Index of the first of each value, -1 where it is absent."""
        v = np.asarray(values, np.uint64)
        known = v >= np.uint64(self.base)
        v = np.where(known, v - np.uint64(self.base), np.uint64(0))
        part = v >> np.uint64(8 * self.width)
        ends = self.closed()
        known &= part < np.uint64(len(ends))
        part = np.where(known, part, 0).astype(np.int64)
        low = v & np.uint64((1 << 8 * self.width) - 1)
        stop = ends[part]
        lo, hi = np.where(part > 0, ends[part - 1], 0), stop.copy()
        live = np.flatnonzero(known & (lo < hi))
        while len(live):  # the low bytes between two pointers, halved
            mid = (lo[live] + hi[live]) >> 1
            less = self._low(mid) < low[live]
            lo[live] = np.where(less, mid + 1, lo[live])
            hi[live] = np.where(less, hi[live], mid)
            live = live[lo[live] < hi[live]]
        ok = known & (lo < stop)
        ok[ok] = self._low(lo[ok]) == low[ok]
        return np.where(ok, lo, -1)

    def arrays(self) -> list[np.ndarray]:
        return [np.array([self.n, self.base, self.width], np.uint64), self.low.reshape(-1), self.high]

    @classmethod
    def of(cls, arrays: list[np.ndarray]) -> EliasFano:
        n, base, width = (int(x) for x in arrays[0].view(np.uint64))
        return cls(n, base, arrays[1].reshape(n, width), arrays[2])


#: Low bytes of a successor's id on a further level.
SUCCESSOR = 4


class NgramTrie:
    """Levels of Elias-Fano sequences, and arrays of values that belong to their entries."""

    def __init__(self, levels: list[EliasFano], values: list[np.ndarray]):
        self.levels, self.values = levels, values

    @classmethod
    def build(cls, contexts: np.ndarray, *successors: tuple[np.ndarray, np.ndarray], values: list[np.ndarray] = ()) -> NgramTrie:
        """Of sorted contexts, and for each further level of (entry before, id of 32 bits), sorted by both."""
        levels = [EliasFano.encode(contexts)]
        for parent, ids in successors:
            levels.append(EliasFano.encode(np.asarray(parent, np.uint64) << np.uint64(8 * SUCCESSOR) | np.asarray(ids, np.uint64), SUCCESSOR, 0))
        return cls(levels, list(values))

    def find(self, contexts: np.ndarray, *ids: np.ndarray) -> np.ndarray:
        """Index in the last level of each n-gram, -1 where it is absent."""
        at = self.levels[0].find(contexts)
        for level, x in zip(self.levels[1:], ids):
            at = np.where(at >= 0, level.find(np.maximum(at, 0).astype(np.uint64) << np.uint64(8 * SUCCESSOR) | np.asarray(x, np.uint64)), -1)
        return at

    def to_bytes(self) -> bytes:
        arrays = [a for x in self.levels for a in x.arrays()]
        kinds = [np.array([ord(c) for c in a.dtype.str[1:].ljust(8)], np.uint8) for a in self.values]
        arrays += [x for k, a in zip(kinds, self.values) for x in (k, np.ascontiguousarray(a))]
        sizes = np.array([len(self.levels), len(self.values), *(a.nbytes for a in arrays)], np.int64)
        return sizes.tobytes() + b"".join(a.tobytes() + bytes(-a.nbytes % 8) for a in arrays)

    @classmethod
    def from_bytes(cls, buffer: bytes | np.ndarray) -> NgramTrie:
        """Views of bytes or of a mapped file."""
        raw = np.frombuffer(buffer, np.uint8)
        levels, values = raw[:16].view(np.int64).tolist()
        count = 3 * levels + 2 * values
        sizes = raw[16 : 16 + 8 * count].view(np.int64)
        at, arrays = 16 + 8 * count, []
        for n in sizes.tolist():
            arrays.append(raw[at : at + n])
            at += n + -n % 8
        held = arrays[3 * levels :]
        return cls([EliasFano.of(arrays[3 * k : 3 * k + 3]) for k in range(levels)], [b.view("<" + bytes(k).decode().strip()) for k, b in zip(held[::2], held[1::2])])
