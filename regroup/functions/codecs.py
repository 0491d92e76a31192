"""Lossless codecs behind one interface, among them an own long-range codec, and the block-sorting transform."""

from __future__ import annotations

import bz2
import io
import lzma
import zlib
from bisect import bisect_left
from dataclasses import dataclass, replace

import numpy as np

from regroup.functions import varint

#: Default and maximal levels; a codec's default window is what its library takes.
LEVELS = {"gzip": (6, 9), "bzip2": (9, 9), "lzma": (6, 9), "longrange": (6, 9), "lz": (1, 1), "zstd": (3, 19), "none": (0, 0)}
#: Dedup windows of the long-range codec, default and maximal, and its block size.
RANGE_WINDOWS, RANGE_BLOCK = (64 << 20, 2 << 30), 64
#: Places that the long-range codec looks up at once, a multiple of its block.
RANGE_SLICE = 1 << 16
#: Bytes that one block-sorting transform takes.
SORT_BLOCK = 900_000


@dataclass(frozen=True)
class Codec:
    name: str = "gzip"
    level: int | None = None
    window: int | None = None

    @property
    def strength(self) -> int:
        return LEVELS[self.name][0] if self.level is None else self.level

    def max(self) -> Codec:
        return replace(self, level=LEVELS[self.name][1], window=RANGE_WINDOWS[1] if self.name == "longrange" else 512 << 20 if self.name == "lzma" else self.window)

    def encode(self, data: bytes) -> bytes:
        if self.name == "gzip":
            return zlib.compress(data, self.strength)
        if self.name == "bzip2":
            return bz2.compress(data, self.strength)
        if self.name == "lzma":
            maximal = self.strength >= 9
            size = min(self.window or 8 << 20, max(1 << 16, 1 << max(1, len(data) - 1).bit_length()))
            return lzma.compress(data, lzma.FORMAT_XZ, filters=[{"id": lzma.FILTER_LZMA2, "preset": 9 | lzma.PRESET_EXTREME if maximal else self.strength, "dict_size": size}])
        if self.name == "longrange":
            return bz2.compress(long_range_encode(data, self.window or RANGE_WINDOWS[0]), 9)
        if self.name == "zstd":
            import zstandard

            return zstandard.ZstdCompressor(level=self.strength).compress(data)
        if self.name == "lz":
            import pyarrow as pa

            return varint.encode(np.array([len(data)])) + (pa.Codec("lz4_raw").compress(data, asbytes=True) if data else b"")
        return data

    def decode(self, blob: bytes) -> bytes:
        if self.name == "gzip":
            return zlib.decompress(blob)
        if self.name == "bzip2":
            return bz2.decompress(blob)
        if self.name == "lzma":
            return lzma.decompress(blob)
        if self.name == "longrange":
            return long_range_decode(bz2.decompress(blob))
        if self.name == "zstd":
            import zstandard

            return zstandard.ZstdDecompressor().decompress(blob)
        if self.name == "lz":
            import pyarrow as pa

            cut = next(i for i, b in enumerate(blob) if b < 128) + 1
            size = int(varint.decode(blob[:cut])[0])
            return pa.Codec("lz4_raw").decompress(blob[cut:], size, asbytes=True) if size else b""
        return blob


def block_values(raw: np.ndarray, block: int) -> np.ndarray:
    """A polynomial hash of the block that begins at each place."""
    h, width, mul = raw.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1), 1, 0xD6E8FEB86659FD93
    while width < block:
        h = h[: len(h) - width] * np.uint64(mul) + h[width:]
        width, mul = width * 2, mul * mul % 2**64
    return h


def aligned_values(raw: np.ndarray, block: int) -> np.ndarray:
    """block_values at every block-th place."""
    h, mul = raw[: len(raw) // block * block].reshape(-1, block).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(1), 0xD6E8FEB86659FD93
    while h.shape[1] > 1:
        h, mul = h[:, ::2] * np.uint64(mul) + h[:, 1::2], mul * mul % 2**64
    return h[:, 0]


def long_range_encode(data: bytes, window: int = RANGE_WINDOWS[0], block: int = RANGE_BLOCK) -> bytes:
    """Literals and copies: repeats of aligned blocks anywhere in the window before, each extended as far as it goes.

    An index of aligned blocks is sorted once by value and place; each place finds the latest equal block before it, and only hits are walked. Places are
    looked up slice by slice, those that no copy covers yet, and those only whose first bits some aligned block has.
    """
    raw, n = np.frombuffer(data, np.uint8), len(data)
    ops: list[int] = []
    literals: list[bytes] = []
    at = 0
    if n >= 2 * block:
        values = np.concatenate([aligned_values(raw[a : a + RANGE_SLICE], block) for a in range(0, n, RANGE_SLICE)])
        known, rank = np.unique(values, return_inverse=True)
        keys = np.sort(rank.astype(np.int64) * (n + 1) + np.arange(len(values)) * block)  # by value, then by place
        bits = min(24, len(known).bit_length() + 4)
        shift, seen = np.uint64(64 - bits), np.zeros(1 << bits, bool)
        seen[known >> shift] = True
    for a in range(0, n - block + 1 if n >= 2 * block else 0, RANGE_SLICE):
        if a + RANGE_SLICE <= at:
            continue
        value = block_values(raw[a : a + RANGE_SLICE + block - 1], block)
        maybe = np.flatnonzero(seen[value >> shift])
        value = value[maybe]
        slot = np.minimum(np.searchsorted(known, value), len(known) - 1)
        hit = known[slot] == value
        hits, base = maybe[hit] + a, slot[hit] * (n + 1)
        source = keys[np.maximum(np.searchsorted(keys, base + hits) - 1, 0)] - base  # the latest before the place, or negative
        near = (source >= 0) & (source < hits) & (hits - source <= window)
        places = hits[near].tolist()
        sources = source[near].tolist()
        i = -1
        while (i := bisect_left(places, at, i + 1)) < len(places):
            place, src = places[i], sources[i]
            if data[src : src + block] != data[place : place + block]:
                continue
            size, step = block, 4096
            while step:
                more = min(step, n - place - size)
                if more > 0 and data[src + size : src + size + more] == data[place + size : place + size + more]:
                    size += more
                elif step == 1:
                    break
                else:
                    step //= 2
                    continue
                if place + size >= n:
                    break
            back = 0
            while place - back > at and src - back > 0 and data[place - back - 1] == data[src - back - 1]:
                back += 1
            place, src, size = place - back, src - back, size + back
            ops += [place - at, size, place - src]
            literals.append(data[at:place])
            at = place + size
    literals.append(data[at:])
    head = varint.encode(np.array([len(ops), *ops], np.uint64))
    return len(head).to_bytes(8, "little") + head + b"".join(literals)


def long_range_decode(blob: bytes) -> bytes:
    cut = 8 + int.from_bytes(blob[:8], "little")
    ops = varint.decode(blob[8:cut]).astype(np.int64).tolist()[1:]
    out, at = bytearray(), cut
    for plain, size, gap in zip(ops[::3], ops[1::3], ops[2::3], strict=True):
        out += blob[at : at + plain]
        at += plain
        begin = len(out) - gap
        while size:  # a copy may overlap what it writes
            part = bytes(out[begin : begin + size])
            out += part
            begin, size = begin + len(part), size - len(part)
    return bytes(out + blob[at:])


def long_range_reach(blob: bytes) -> int:
    """The farthest that a copy of the long-range codec's blob reaches back. A window of that many bytes or more makes the same blob: hits that it would
    drop were not taken."""
    with bz2.BZ2File(io.BytesIO(blob)) as f:
        ops = varint.decode(f.read(int.from_bytes(f.read(8), "little"))).astype(np.int64)[1:]
    return int(ops[2::3].max()) if len(ops) else 0


def bwt(data: bytes) -> tuple[bytes, int]:
    """Last column of the sorted rotations, and where the text itself stands among them; ranks by seven bytes, then by doubling."""
    n = len(data)
    if not n:
        return b"", 0
    raw = np.frombuffer(data, np.uint8)
    turned, key, width = np.resize(raw, n + 7).astype(np.int64), np.zeros(n, np.int64), 7
    for i in range(width):
        key = key << 8 | turned[i : n + i]
    rank = np.unique(key, return_inverse=True)[1]
    while width < n and rank.max() < n - 1:  # done as soon as all rotations differ
        rank = np.unique(rank * (n + 1) + rank[(np.arange(n) + width) % n], return_inverse=True)[1]
        width *= 2
    order = np.argsort(rank, kind="stable")
    return raw[(order - 1) % n].tobytes(), int(np.flatnonzero(order == 0)[0])


def ibwt(last: bytes, index: int) -> bytes:
    follow = np.argsort(np.frombuffer(last, np.uint8), kind="stable").tolist()
    out, at = bytearray(), index
    for _ in follow:
        at = follow[at]
        out.append(last[at])
    return bytes(out)


def bwt_blocks(data: bytes, block: int = SORT_BLOCK) -> list[tuple[bytes, int]]:
    """Any length: the transform of each block, with an index of its own."""
    return [bwt(data[at : at + block]) for at in range(0, len(data), block)]


def ibwt_blocks(blocks: list[tuple[bytes, int]]) -> bytes:
    return b"".join(ibwt(last, index) for last, index in blocks)
