"""Vectorised word kernels over the buffers of Arrow string columns.

A batch of texts is one run of bytes with a boundary a text. Words are maximal runs of word bytes;
each gets a 64-bit fingerprint from prefix sums over its bytes, so no word becomes a Python
object. Work goes piece by piece, so memory stays a small multiple of the batch, and a text of any
length is taken whole. Null texts count as empty.
"""

from __future__ import annotations

import contextlib
import ctypes

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE = 1 << 18
_MUL = np.uint64(0x9E3779B97F4A7C15)  # odd, so invertible modulo 2**64
_GRAM = np.uint64(0xD6E8FEB86659FD93)
SECOND = np.uint64(0xA24BAED4963EE407)

#: Word bytes: all but tab, line feed, vertical tab, form feed, carriage return, space.
NOT_SPACE = np.ones(256, dtype=bool)
NOT_SPACE[[0x20, *range(0x09, 0x0E)]] = False
#: Word bytes: ASCII digits and letters, and all bytes of non-ASCII characters.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
#: Bytes with A-Z as a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 0x20


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTES = mix(np.arange(1, 257, dtype=np.uint64) * _MUL)
_BYTES_LOWER = _BYTES[LOWER]
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(PIECE, n)
        up, down = np.full(size, _MUL), np.full(size, np.uint64(pow(int(_MUL), -1, 1 << 64)))
        up[0] = down[0] = 1
        _POWERS[:] = [np.cumprod(up), np.cumprod(down)]
    return _POWERS[0], _POWERS[1]


def buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and len + 1 offsets into them."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    _, offsets, data = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def slices(column, most: int = 1 << 22):
    """(first row, last row + 1) of runs of rows with about so many bytes."""
    offsets = buffers(column)[1]
    i = 0
    while i < len(offsets) - 1:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, j
        i = j


def tidy() -> None:
    """Give freed memory back, so that workers that wait for a task stay small."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


class Words:
    """Words of a batch: byte starts and ends, first word of each text, fingerprints."""

    def __init__(self, column, word_bytes: np.ndarray = NOT_SPACE, lower: bool = False):
        self.data, self.offsets = buffers(column)
        inside = word_bytes[self.data]
        edges = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        n = len(inside)
        if n and inside[0]:
            edges = np.concatenate(([0], edges))
        if n and inside[-1]:
            edges = np.concatenate((edges, [n]))
        starts, ends = edges[0::2], edges[1::2]
        cut = self.offsets[1:-1]
        cut = np.unique(cut[(cut > 0) & (cut < n)])
        cut = cut[inside[cut] & inside[cut - 1]] if len(cut) else cut
        if len(cut):
            starts, ends = np.sort(np.concatenate((starts, cut))), np.sort(np.concatenate((ends, cut)))
        self.starts, self.ends = starts, ends
        self.first = np.searchsorted(starts, self.offsets)
        self.counts = np.diff(self.first)
        self._lower = lower
        self._hash: np.ndarray | None = None

    def __len__(self) -> int:
        return len(self.starts)

    @property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.counts)), self.counts)

    @property
    def hash(self) -> np.ndarray:
        if self._hash is None:
            self._hash = fingerprints(self.data, self.starts, self.ends, self._lower)
        return self._hash

    def room(self) -> np.ndarray:
        """Words from each word to the end of its text, itself included."""
        return np.repeat(self.first[1:], self.counts) - np.arange(len(self))


def fingerprints(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> np.ndarray:
    table = _BYTES_LOWER if lower else _BYTES
    out = np.empty(len(starts), np.uint64)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(ends, starts[i] + PIECE, "right")))
        base = starts[i]
        up, down = _powers(int(ends[j - 1] - base) + 1)
        sums = np.zeros(int(ends[j - 1] - base) + 1, np.uint64)
        np.cumsum(table[data[base : ends[j - 1]]] * up[: len(sums) - 1], out=sums[1:])
        s, e = starts[i:j] - base, ends[i:j] - base
        out[i:j] = mix((sums[e] - sums[s]) * down[s] + (e - s).astype(np.uint64))
        i = j
    return out


def grams(h: np.ndarray, n: int, base: np.uint64 = _GRAM) -> np.ndarray:
    """Fingerprints of n consecutive values from each position (len - n + 1, if any); other odd bases give independent ones."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    done, out, power, size, factor = 0, None, h, 1, base
    with np.errstate(over="ignore"):
        lead = np.uint64(1)
        while True:
            if n & size:
                if out is None:
                    out, done, lead = power, size, factor
                else:
                    out = out[: len(h) - done - size + 1] + lead * power[done : len(h) - size + 1]
                    done, lead = done + size, lead * factor
            if done == n:
                return mix(out)
            power = power[: len(power) - size] + factor * power[size:]
            factor, size = factor * factor, size * 2
