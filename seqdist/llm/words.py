"""Words of many texts at once: positions and 64-bit hashes out of an Arrow column's bytes, without a Python object a word.

The hash of a word is a polynomial in its bytes modulo 2^64 (each byte first replaced by a random 64-bit number), taken from
prefix sums: hash = (sum up to its end - sum up to its start) / base^start, where the odd base has an inverse modulo 2^64.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute

from .shared import mix64

_random = np.random.Generator(np.random.PCG64(20240229))
BYTE = _random.integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
#: What parts words: ASCII blanks; or all ASCII characters but digits and lower-case letters.
BLANKS = np.zeros(256, dtype=bool)
BLANKS[[32, *range(9, 14)]] = True
MARKS = np.zeros(256, dtype=bool)
MARKS[[*range(0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)]] = True


class Powers:
    """base^0, base^1, ... modulo 2^64, as far as they were asked for."""

    def __init__(self, base: int):
        self.base, self.known = np.uint64(base), np.ones(1, dtype=np.uint64)

    def __call__(self, n: int) -> np.ndarray:
        if len(self.known) < n:
            steps = np.full(max(n, 1 << 16), self.base, dtype=np.uint64)
            steps[0] = 1
            self.known = np.cumprod(steps, dtype=np.uint64)
        return self.known[:n]


_up, _down = Powers(_BASE), Powers(_INVERSE)


class Rolling:
    """Hashes of any stretch of a sequence of 64-bit values, equal for equal stretches wherever they stand."""

    def __init__(self, values: np.ndarray):
        self.sums = np.zeros(len(values) + 1, dtype=np.uint64)
        np.cumsum(values * _up(len(values)), out=self.sums[1:])
        self.down = _down(len(values) + 1)

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix64((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))


@dataclass
class Words:
    """Words of the texts of a slice: bytes data[start:end] each; those of text i are first[i]:first[i+1]."""

    data: np.ndarray
    at: np.ndarray  # where each text starts in data, and the end
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray
    bytes: Rolling

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    @property
    def text(self) -> np.ndarray:
        """The text each word is of."""
        return np.repeat(np.arange(len(self.first) - 1), self.counts)

    def runs(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """First word of each run of n words within one text, and the run's hash."""
        inside = np.maximum(self.counts - n + 1, 0)
        from_ = np.repeat(self.first[:-1] - (np.cumsum(inside) - inside), inside) + np.arange(inside.sum())
        return from_, Rolling(self.hash)(from_, from_ + n)


def sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sum of the values of each text."""
    total = np.zeros(len(values) + 1, dtype=np.int64)
    np.cumsum(values, out=total[1:])
    return total[first[1:]] - total[first[:-1]]


def slices(column: pa.Array, most: int = 512 << 10) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts together have about `most` bytes (or one text, if that is longer)."""
    sizes = np.asarray(pa.compute.fill_null(pa.compute.binary_length(column), 0), dtype=np.int64)
    at, total = 0, np.cumsum(sizes)
    while at < len(sizes):
        before = total[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(total, before + most, side="right")))
        yield at, to
        at = to


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts in a row, and where each starts, with the end; null is an empty text."""
    column = pa.compute.fill_null(column, "" if pa.types.is_string(column.type) else b"").cast(pa.large_binary())
    if not len(column):
        return np.zeros(0, dtype=np.uint8), np.zeros(1, dtype=np.int64)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    values = column.buffers()[2]
    data = np.frombuffer(values, dtype=np.uint8)[offsets[0] : offsets[-1]] if values is not None else np.zeros(0, dtype=np.uint8)
    return data, offsets - offsets[0]


def words(column: pa.Array, parts: np.ndarray = BLANKS, lower: bool = False) -> Words:
    """Words of the texts in the column; null is an empty text."""
    data, at = raw(column)
    data = LOWER[data] if lower else data
    inner = ~parts[data]
    before, after = np.zeros(len(data), dtype=bool), np.zeros(len(data), dtype=bool)
    before[1:], after[:-1] = inner[:-1], inner[1:]
    edges = at[at < len(data)]
    before[edges] = False
    after[edges[edges > 0] - 1] = False
    start, end = np.flatnonzero(inner & ~before), np.flatnonzero(inner & ~after) + 1
    rolling = Rolling(BYTE[data])
    return Words(data, at, start, end, np.searchsorted(start, at), rolling(start, end), rolling)
