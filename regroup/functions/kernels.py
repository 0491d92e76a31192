"""Byte kernels in numpy: window hashes, content-defined cuts, resemblance features, super-features."""

from __future__ import annotations

import bisect
import functools

import numpy as np

CUT_WINDOW, FEATURE_WINDOW = 64, 32
_ODD = 0x2C1B3C6D


@functools.lru_cache(maxsize=8)
def byte_table(seed: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(seed)).integers(0, 2**32, 256, dtype=np.uint32)


@functools.lru_cache(maxsize=8)
def permutations(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Multipliers (odd) and offsets of n linear permutations modulo 2^32."""
    rng = np.random.Generator(np.random.PCG64(seed + 1))
    return rng.integers(0, 2**31, n, dtype=np.uint32) * np.uint32(2) + np.uint32(1), rng.integers(0, 2**32, n, dtype=np.uint32)


def window_hashes(raw: np.ndarray, seed: int = 17) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the last 32 and of the last 64 bytes at every place, by doubling; shorter windows at the start."""
    h, width, mul = byte_table(seed)[raw], 1, _ODD
    short = h
    while width < CUT_WINDOW:
        if width == FEATURE_WINDOW:
            short = h
        more = h.copy()
        more[width:] += h[:-width] * np.uint32(mul) if len(h) > width else np.uint32(0)
        h, width, mul = more, width * 2, mul * mul % 2**32
    return short, h


def cuts_fixed(n: int, size: int) -> np.ndarray:
    """Ends of fixed chunks."""
    return np.append(np.arange(size, n, size), n) if n else np.zeros(0, np.int64)


def cuts_variable(hashes: np.ndarray, low: int, avg: int, high: int) -> np.ndarray:
    """Ends of content-defined chunks: after a place whose hash has its leading bits zero, at least low and at most high bytes on."""
    n = len(hashes)
    bits = max(1, round(np.log2(max(2, avg - low))))
    spots = (np.flatnonzero(hashes >> np.uint32(32 - bits) == 0) + 1).tolist()
    ends, start = [], 0
    while start < n:
        at = bisect.bisect_left(spots, start + low)
        end = min(spots[at] if at < len(spots) else n, start + high, n)
        ends.append(end)
        start = end
    return np.array(ends, np.int64)


def mix64(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def features(short: np.ndarray, begins: np.ndarray, ends: np.ndarray, n: int, seed: int = 17, sample_bits: int = 0) -> np.ndarray:
    """Per chunk, the maximum of each permutation over hashes of the 32-byte windows inside the chunk.

    A chunk shorter than a window uses the hash of its last byte's partial window. With sample_bits only hashes whose leading bits are zero
    are permuted, if a chunk has any.
    """
    chunks = len(begins)
    if not chunks:
        return np.zeros((0, n), np.uint32)
    first = np.minimum(begins + FEATURE_WINDOW - 1, ends - 1)
    inside = np.zeros(len(short) + 1, np.int32)
    np.add.at(inside, first, 1)
    np.add.at(inside, ends, -1)
    use = np.cumsum(inside[:-1]) > 0
    if sample_bits:
        picked = use & (short >> np.uint32(32 - sample_bits) == 0)
        has = np.add.reduceat(np.append(picked, False), np.stack([first, ends], 1).ravel())[::2] > 0
        for i in np.flatnonzero(~has):
            picked[first[i] : ends[i]] = True
        use = picked
    places = np.flatnonzero(use)
    h = short[places]
    head = np.searchsorted(places, begins)
    mul, add = permutations(n, seed)
    return np.stack([np.maximum.reduceat(h * m + a, head) for m, a in zip(mul, add, strict=True)], axis=1)


def super_features(f: np.ndarray, slots: int) -> np.ndarray:
    """A 64-bit hash of each group of consecutive features."""
    per = f.shape[1] // slots
    out = np.empty((len(f), slots), np.uint64)
    for k in range(slots):
        h = np.full(len(f), k + 1, np.uint64)
        for j in range(k * per, (k + 1) * per):
            h = mix64(h * np.uint64(0x9E3779B97F4A7C15) + f[:, j].astype(np.uint64))
        out[:, k] = h
    return out


def bloom_places(values: np.ndarray, bits: int, probes: int) -> np.ndarray:
    """The bits that each value sets, from two hashes."""
    a = mix64(values.astype(np.int64).view(np.uint64))
    b = mix64(a ^ np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    return ((a[:, None] + np.arange(probes, dtype=np.uint64) * b[:, None]) % np.uint64(bits)).astype(np.int64)
