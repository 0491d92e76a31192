"""Variable-length integers: how recipes are stored."""

from __future__ import annotations

import numpy as np


def zigzag(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.int64)
    return ((x << 1) ^ (x >> 63)).astype(np.uint64)


def unzigzag(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64)
    return (x >> np.uint64(1)).astype(np.int64) ^ -(x & np.uint64(1)).astype(np.int64)


def encode(values: np.ndarray) -> bytes:
    """Seven bits a byte, low bits first, the top bit set where more follow."""
    v = np.asarray(values).astype(np.uint64)
    size = np.ones(len(v), np.int64)
    for k in range(1, 10):
        size += v >> np.uint64(7 * k) > 0 if 7 * k < 64 else 0
    end = np.cumsum(size)
    out = np.zeros(int(end[-1]) if len(v) else 0, np.uint8)
    begin = end - size
    for k in range(int(size.max()) if len(v) else 0):
        some = size > k
        part = (v[some] >> np.uint64(7 * k)).astype(np.uint8) & 127
        out[begin[some] + k] = part | np.where(size[some] > k + 1, 128, 0).astype(np.uint8)
    return out.tobytes()


def decode(blob: bytes) -> np.ndarray:
    raw = np.frombuffer(blob, np.uint8)
    last = np.flatnonzero(raw < 128)
    begin = np.concatenate(([0], last[:-1] + 1)) if len(last) else last
    shift = np.arange(len(raw)) - np.repeat(begin, last - begin + 1)
    parts = (raw & 127).astype(np.uint64) << (7 * shift).astype(np.uint64)
    return np.add.reduceat(parts, begin) if len(last) else np.zeros(0, np.uint64)


def encode_recipe(columns: list[np.ndarray]) -> bytes:
    """Columns of one length, each as zig-zag differences."""
    body = [encode(zigzag(np.diff(c, prepend=0))) for c in columns]
    head = encode(np.array([len(columns), *map(len, body)]))
    return bytes([len(head)]) + head + b"".join(body)


def decode_recipe(blob: bytes) -> list[np.ndarray]:
    head = decode(blob[1 : 1 + blob[0]]).astype(int)
    at, out = 1 + blob[0], []
    for size in head[1:]:
        out.append(np.cumsum(unzigzag(decode(blob[at : at + size]))))
        at += size
    return out
