"""Hashed byte n-grams of whole texts, for the linear classifiers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_SEEDS = {2: 0x51000000, 3: 0x9E3779B1}


def texts(column: pa.Array) -> Iterator[np.ndarray]:
    """The bytes of each text; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    ends = np.frombuffer(column.buffers()[1], np.int64, len(column) + 1, column.offset * 8)
    data = np.frombuffer(column.buffers()[2] or b"", np.uint8)
    for a, b in zip(ends[:-1], ends[1:], strict=True):
        yield data[a:b]


def buckets(data: np.ndarray, n: int, bits: int) -> np.ndarray:
    """The hash bucket of every n-gram of the bytes."""
    out = codes(data, n).view(np.uint32) + np.uint32(_SEEDS[n])
    out *= np.uint32(0x9E3779B1)
    out >>= np.uint32(32 - bits)
    return out.view(np.int32)


def codes(data: np.ndarray, n: int) -> np.ndarray:
    """The packed n-grams of the bytes, n at most 3."""
    if len(data) < n:
        return np.zeros(0, np.int32)
    out = data[: len(data) - n + 1].astype(np.int32)
    for k in range(1, n):
        out = (out << 8) | data[k : len(data) - n + 1 + k]
    return out


class Grams:
    """Distinct (or counted) hashed grams of sizes ns in 2**bits buckets."""

    def __init__(self, ns: tuple[int, ...] = (2, 3), bits: int = 18):
        self.ns, self.bits, self._seen = ns, bits, np.zeros(1 << bits, bool)

    def indicators(self, data: np.ndarray) -> np.ndarray:
        """Sorted buckets of the grams that occur."""
        found = [buckets(data, n, self.bits) for n in self.ns]
        if sum(map(len, found)) < 20_000:
            return np.unique(np.concatenate(found))
        for x in found:  # long texts: mark instead of sorting
            self._seen[x] = True
        out = np.flatnonzero(self._seen).astype(np.int32)
        self._seen[out] = False
        return out

    def counts(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return np.unique(np.concatenate([buckets(data, n, self.bits) for n in self.ns]), return_counts=True)
