"""Canonical Huffman codes over integer symbols, bit packing and Zstd."""

from __future__ import annotations

import heapq
import struct
import zlib

import numpy as np

try:
    import zstandard
except ImportError:  # the code still runs without it, with larger files
    zstandard = None

LIMIT = 20


def chunk_of(n: int) -> int:
    """Symbols between two stored bit offsets of a stream of n: about the square root, as chunks are decoded side by side."""
    return int(min(4096, max(128, 1 << int(np.log2(max(1, n)) / 2 + 0.5))))


def squeeze(data: bytes, level: int = 3) -> bytes:
    return b"Z" + zstandard.ZstdCompressor(level=level).compress(data) if zstandard else b"D" + zlib.compress(data, 6)


def expand(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data[1:]) if data[:1] == b"Z" else zlib.decompress(data[1:])


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Huffman code length of each symbol with the given positive counts; a lone symbol gets one bit."""
    n = len(counts)
    if n <= 1:
        return np.ones(n, np.int64)
    w = np.asarray(counts, np.int64)
    while True:
        heap = [(int(c), i) for i, c in enumerate(w)]
        heapq.heapify(heap)
        parent = np.zeros(2 * n - 1, np.int64)
        new = n
        while len(heap) > 1:
            a, i = heapq.heappop(heap)
            b, j = heapq.heappop(heap)
            parent[i] = parent[j] = new
            heapq.heappush(heap, (a + b, new))
            new += 1
        depth = np.zeros(2 * n - 1, np.int64)
        for i in range(2 * n - 3, -1, -1):
            depth[i] = depth[parent[i]] + 1
        if depth[:n].max() <= max(limit, int(np.ceil(np.log2(n)))):
            return depth[:n]
        w = (w + 1) // 2


def huffman_bits(counts: np.ndarray) -> int:
    """Bits of all symbols under their Huffman code."""
    counts = np.asarray(counts, np.int64)
    return int((counts * code_lengths(counts)).sum()) if len(counts) else 0


def shannon_bits(counts: np.ndarray) -> float:
    """Entropy of the counts in bits, all symbols together."""
    c = np.asarray(counts, float)
    c = c[c > 0]
    return float(-(c * np.log2(c / c.sum())).sum()) if len(c) else 0.0


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes of symbols in order, from their lengths."""
    codes = np.zeros(len(lengths), np.int64)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    code, last = 0, 0
    for i in order:
        code <<= int(lengths[i]) - last
        last = int(lengths[i])
        codes[i] = code
        code += 1
    return codes


def pack(symbols: np.ndarray) -> bytes:
    """A self-contained stream: table, chunk offsets and bits."""
    n = len(symbols)
    if not n:
        return struct.pack("<II", 0, 0)
    names, ids, counts = np.unique(symbols, return_inverse=True, return_counts=True)
    lengths = code_lengths(counts)
    codes = canonical(lengths)
    size = lengths[ids]
    ends = np.cumsum(size)
    starts = ends - size
    bits = np.zeros(int(ends[-1]), np.uint8)
    code = codes[ids]
    for b in range(int(lengths.max())):  # one plane of bits at a time
        has = size > b
        bits[starts[has] + b] = (code[has] >> (size[has] - 1 - b)) & 1
    table = squeeze(np.diff(names, prepend=0).astype(np.int32).tobytes() + lengths.astype(np.uint8).tobytes())
    marks = starts[:: chunk_of(n)].astype(np.int64)
    offsets = squeeze(np.diff(marks, prepend=0).astype(np.int32).tobytes())
    body = squeeze(np.packbits(bits).tobytes())
    return struct.pack("<IIIII", n, len(names), len(table), len(offsets), len(body)) + table + offsets + body


def unpack(stream: bytes) -> np.ndarray:
    """The symbols of a packed stream."""
    n, k = struct.unpack_from("<II", stream)
    if not n:
        return np.zeros(0, np.int32)
    _, _, a, b, c = struct.unpack_from("<IIIII", stream)
    at = 20
    table, offsets, body = expand(stream[at : at + a]), expand(stream[at + a : at + a + b]), expand(stream[at + a + b : at + a + b + c])
    names = np.cumsum(np.frombuffer(table, np.int32, k)).astype(np.int32)
    lengths = np.frombuffer(table, np.uint8, k, 4 * k).astype(np.int64)
    codes, top = canonical(lengths), int(lengths.max())
    who = np.zeros(1 << top, np.int32)
    for i in np.argsort(codes << (top - lengths)):
        base = int(codes[i]) << (top - int(lengths[i]))
        who[base : base + (1 << (top - int(lengths[i])))] = i
    data = np.frombuffer(body + b"\0" * 8, np.uint8).astype(np.int64)
    at_bit = np.cumsum(np.frombuffer(offsets, np.int32)).astype(np.int64)
    chunk = chunk_of(n)
    out = np.zeros(len(at_bit) * chunk, np.int32)
    lanes = np.arange(len(at_bit)) * chunk
    full = n - (len(at_bit) - 1) * chunk
    for i in range(min(chunk, n)):
        live = slice(None) if i < full else slice(0, -1)
        bit = at_bit[live]
        if not len(bit):
            break
        byte = bit >> 3
        window = (data[byte] << 24) | (data[byte + 1] << 16) | (data[byte + 2] << 8) | data[byte + 3]
        s = who[(window >> (32 - top - (bit & 7))) & ((1 << top) - 1)]
        out[lanes[live] + i] = s
        at_bit[live] += lengths[s]
    return names[out[:n]]
