"""Codecs of block positions: Elias gamma of the gaps, general-purpose compression, or none."""

from __future__ import annotations

import zlib

import numpy as np


def gamma_encode(values: np.ndarray) -> bytes:
    """Values of 1 or more: as many zeros as the value has bits after its first, then the value in binary."""
    v = np.asarray(values, np.int64)
    if not len(v):
        return b""
    n = np.frexp(v.astype(np.float64))[1].astype(np.int64)  # bits of each value
    end = np.cumsum(2 * n - 1)
    bits = np.zeros(int(end[-1]), np.uint8)
    for k in range(int(n.max())):  # bit k, counted from the last
        own = n > k
        bits[end[own] - 1 - k] = (v[own] >> k) & 1
    return np.packbits(bits).tobytes()


def gamma_decode(data: bytes, count: int) -> np.ndarray:
    return gamma_decode_many([data], np.array([count]))


def gamma_decode_many(parts: list[bytes], counts: np.ndarray) -> np.ndarray:
    """The values of all parts in a row. All parts advance together, one value each a step, so that the work of Python
    is that of the longest part and not of all."""
    counts = np.asarray(counts, np.int64)
    out = np.zeros(int(counts.sum()), np.int64)
    if not len(out):
        return out
    size = np.fromiter(map(len, parts), np.int64, len(parts))
    bits = np.unpackbits(np.frombuffer(b"".join(parts), np.uint8))
    ones = np.flatnonzero(bits)
    ahead = ones[np.minimum(np.cumsum(bits, dtype=np.int64) - bits, len(ones) - 1)]  # the next one at or after each bit
    order = np.argsort(-counts, kind="stable")
    at, place = (np.cumsum(size) - size)[order] * 8, (np.cumsum(counts) - counts)[order]
    left = counts[order]
    first, width = np.zeros(len(out), np.int64), np.zeros(len(out), np.int64)
    alive = int((left > 0).sum())
    for k in range(int(left[0])):
        while alive and left[alive - 1] <= k:
            alive -= 1
        one = ahead[at[:alive]]
        first[place[:alive] + k], width[place[:alive] + k] = one, one - at[:alive]
        at[:alive] = 2 * one - at[:alive] + 1
    for k in range(int(width.max()) + 1):
        own = width >= k
        out[own] = (out[own] << 1) | bits[first[own] + k]
    return out


def encode(positions: np.ndarray, codec: str) -> bytes:
    """Sorted distinct cell positions of one block."""
    gaps = np.diff(positions, prepend=-1)
    if codec == "gamma":
        return gamma_encode(gaps)
    raw = np.asarray(positions, "<u4").tobytes()
    if codec == "gzip":
        return zlib.compress(raw, 6)
    if codec == "zstd":
        import zstandard

        return zstandard.ZstdCompressor(3).compress(raw)
    if codec == "none":
        return raw
    raise ValueError(codec)


def decode(data: bytes, count: int, codec: str) -> np.ndarray:
    if codec == "gamma":
        return np.cumsum(gamma_decode(data, count)) - 1
    if codec == "gzip":
        data = zlib.decompress(data)
    elif codec == "zstd":
        import zstandard

        data = zstandard.ZstdDecompressor().decompress(data)
    return np.frombuffer(data, "<u4").astype(np.int64)


def decode_many(parts: list[bytes], counts: np.ndarray, codec: str) -> np.ndarray:
    """Positions of the cells of many blocks in a row."""
    if codec != "gamma":
        return np.concatenate([np.zeros(0, np.int64), *(decode(p, int(n), codec) for p, n in zip(parts, counts, strict=True))])
    gaps = gamma_decode_many(parts, counts)
    total = np.cumsum(gaps)
    end = np.cumsum(counts)
    before = np.concatenate(([0], total))[end - counts]
    return total - np.repeat(before, counts) - 1
