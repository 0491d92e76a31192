"""Suffix array by the difference-cover method (modulo 3), in numpy."""

from __future__ import annotations

import numpy as np

#: Symbols that one call may hold: packed sort keys of three ranks must fit in 63 bits.
LARGEST = 2_000_000


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Order of all suffixes of a sequence of non-negative integers.

    Suffixes at places 1 and 2 modulo 3 are sorted by their first three symbols and named; equal names are told apart by the suffix
    array of the names. The rest sort by one symbol and a name's rank, and merge in by binary search.
    """
    n = len(symbols)
    if n > LARGEST:
        raise ValueError("cut the sequence into smaller ones")
    if n < 8:
        own = symbols.tolist()
        return np.array(sorted(range(n), key=lambda i: own[i:]), np.int64)
    s = np.zeros(n + 5, np.int64)
    s[:n] = symbols.astype(np.int64) + 1
    base = int(s.max()) + 1
    if base > n + 2:
        s[:n] = np.unique(s[:n], return_inverse=True)[1] + 1
        base = int(s.max()) + 1
    one, two = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)
    cover = np.concatenate((one, two))
    key = (s[cover] * base + s[cover + 1]) * base + s[cover + 2]
    order = np.argsort(key)
    new = np.ones(len(cover), bool)
    new[1:] = key[order][1:] != key[order][:-1]
    name = np.empty(len(cover), np.int64)
    name[order] = np.cumsum(new) - 1
    if not new.all():
        order = suffix_array(name)
    rank = np.zeros(n + 5, np.int64)
    rank[cover[order]] = np.arange(1, len(cover) + 1)
    sorted_cover = cover[order]
    sorted_cover = sorted_cover[sorted_cover < n]
    top = len(cover) + 2
    zero = np.arange(0, n, 3)
    zero_key = s[zero] * top + rank[zero + 1]
    zero = zero[np.argsort(zero_key)]
    ones, twos = sorted_cover[sorted_cover % 3 == 1], sorted_cover[sorted_cover % 3 == 2]
    below = np.searchsorted(s[ones] * top + rank[ones + 1], s[zero] * top + rank[zero + 1])
    below += np.searchsorted((s[twos] * base + s[twos + 1]) * top + rank[twos + 2], (s[zero] * base + s[zero + 1]) * top + rank[zero + 2])
    out = np.empty(n, np.int64)
    at = below + np.arange(len(zero))
    rest = np.ones(n, bool)
    rest[at] = False
    out[at], out[rest] = zero, sorted_cover
    return out
