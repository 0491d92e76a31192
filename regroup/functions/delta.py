"""Delta of one chunk against another: a copy and insert script, or a codec primed with the base."""

from __future__ import annotations

import zlib

import numpy as np

from regroup.functions import varint
from regroup.functions.codecs import block_values


def _common(a: np.ndarray, b: np.ndarray) -> int:
    """Length of the common beginning."""
    n = min(len(a), len(b))
    differ = np.flatnonzero(a[:n] != b[:n])
    return int(differ[0]) if len(differ) else n


def delta_encode(base: bytes, target: bytes, block: int = 16) -> bytes:
    """Copies found through an index of the base's aligned blocks and extended both ways; the rest inserted.

    All places of the target are looked up in the index at once; only hits that no copy covers yet are walked.
    """
    old, new = np.frombuffer(base, np.uint8), np.frombuffer(target, np.uint8)
    ops: list[int] = []
    inserted = []
    done = 0
    if len(old) >= block and len(new) >= block:
        known, first = np.unique(block_values(old, block)[::block], return_index=True)
        value = block_values(new, block)
        slot = np.minimum(np.searchsorted(known, value), len(known) - 1)
        places = np.flatnonzero(known[slot] == value)
        for at, src in zip(places.tolist(), (first[slot[places]] * block).tolist(), strict=True):
            if at < done or base[src : src + block] != target[at : at + block]:
                continue
            size = block + _common(new[at + block :], old[src + block :])
            back = _common(new[done:at][::-1], old[:src][::-1])
            begin = at - back
            ops += [begin - done, src - back, size + back]
            inserted.append(target[done:begin])
            done = at + size
    inserted.append(target[done:])
    head = varint.encode(np.array([len(ops), *ops], np.uint64))
    return len(head).to_bytes(4, "little") + head + b"".join(inserted)


def delta_decode(base: bytes, script: bytes) -> bytes:
    cut = 4 + int.from_bytes(script[:4], "little")
    ops = varint.decode(script[4:cut]).astype(np.int64).tolist()[1:]
    out, at = bytearray(), cut
    for plain, src, size in zip(ops[::3], ops[1::3], ops[2::3], strict=True):
        out += script[at : at + plain] + base[src : src + size]
        at += plain
    return bytes(out + script[at:])


def primed_encode(base: bytes, target: bytes, level: int = 6) -> bytes:
    """Delta and compression at once: deflate with the base as its dictionary."""
    c = zlib.compressobj(level, zdict=base[-32768:])
    return c.compress(target) + c.flush()


def primed_decode(base: bytes, blob: bytes) -> bytes:
    d = zlib.decompressobj(zdict=base[-32768:])
    return d.decompress(blob) + d.flush()
