"""Vectorised reading of Arrow string columns: no loop over bytes or words in Python."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

IS_SPACE = np.zeros(256, bool)
IS_SPACE[[9, 10, 11, 12, 13, 32]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_BASE = 0x9E3779B97F4A7C15 | 1
_rng = np.random.Generator(np.random.PCG64(20_011))
BYTE_CODES = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_powers = {"n": 0}


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all values and n + 1 offsets; null counts as empty."""
    column = pc.fill_null(column, "")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    _, offs, data = column.buffers()
    off = np.frombuffer(offs, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(batch: pa.RecordBatch, text: str = "text", most_bytes: int = 1 << 21) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows of about most_bytes of text, so that scratch memory is bounded (a row is never cut)."""
    if batch.num_rows == 0:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(sizes)
    start = 0
    while start < len(ends):
        before = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, before + most_bytes, "right")))
        yield batch.slice(start, stop - start)
        start = stop


def mix64(x: np.ndarray) -> np.ndarray:
    """A public 64-bit finaliser (splitmix)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """B^i and B^-i mod 2^64 for i < n, kept between calls."""
    if _powers["n"] < n:
        n = max(n, 1 << 21)
        inverse = pow(_BASE, -1, 2**64)
        for name, base in (("up", _BASE), ("down", inverse)):
            all_ = np.full(n, base, np.uint64)
            all_[0] = 1
            _powers[name] = np.multiply.accumulate(all_)
        _powers["n"] = n
    return _powers["up"][:n], _powers["down"][:n]


class Words:
    """Words (runs of bytes that are not ASCII white space) of a batch of texts: begin, end, document of each."""

    def __init__(self, raw: np.ndarray, off: np.ndarray):
        self.raw, self.off = raw, off
        word = ~IS_SPACE[raw]
        full = np.flatnonzero(np.diff(off) > 0)
        first = np.ones(len(raw), bool)
        first[1:] = ~word[:-1]
        first[off[full]] = True
        last = np.ones(len(raw), bool)
        last[:-1] = ~word[1:]
        last[off[full + 1] - 1] = True
        self.begin = np.flatnonzero(word & first)
        self.end = np.flatnonzero(word & last) + 1
        self.per_doc = np.diff(np.searchsorted(self.begin, off))

    def hashes(self) -> np.ndarray:
        up, down = powers(len(self.raw) + 1)
        total = np.zeros(len(self.raw) + 1, np.uint64)
        np.cumsum(BYTE_CODES[self.raw] * up[: len(self.raw)], out=total[1:])
        return mix64((total[self.end] - total[self.begin]) * down[self.begin] + (self.end - self.begin).astype(np.uint64))


def shingles(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all runs of n words and how many each document has; a shorter document has its whole sequence."""
    h = words.hashes()
    count, starts = words.per_doc, np.concatenate(([0], np.cumsum(words.per_doc)))
    here = np.minimum(count, n)
    each = np.where(count == 0, 0, np.maximum(count - n + 1, 1))
    first = np.repeat(starts[:-1] - np.concatenate(([0], np.cumsum(each)[:-1])), each) + np.arange(each.sum())
    doc_len = np.repeat(here, each)
    out = mix64(doc_len.astype(np.uint64))
    for i in range(n):
        more = i < doc_len
        out[more] = mix64(out[more] * np.uint64(0x9FB21C651E98DF25) + h[first[more] + i])
    return out, each
