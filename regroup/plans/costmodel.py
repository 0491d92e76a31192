"""What moving costs: numbers for plain values, expressions for columns (both by the same arithmetic)."""

from __future__ import annotations

import math

from pyspark.sql import functions as F


def cost_multipass(size, passes, bandwidth):
    """Seconds for so many sequential readings."""
    return passes * size / bandwidth


def cost_per_chunk(size, chunk, reads_per_s):
    """Seconds for a positioned read of each chunk."""
    return size / chunk / reads_per_s


def breakeven_fraction(passes, reads_per_s, chunk, bandwidth):
    """Share of dispersed chunks below which positioned reads besides one pass are cheaper than further passes."""
    return (passes - 1) * reads_per_s * chunk / bandwidth


def cost_broken_stream(size, passes, bandwidth, fraction):
    """Passes whose stream skips the dispersed share."""
    return cost_multipass(size, passes, bandwidth) * (1 - fraction)


def passes(unique_bytes, band_bytes):
    if isinstance(unique_bytes, int | float) and isinstance(band_bytes, int | float):
        return max(1, math.ceil(unique_bytes / band_bytes))
    return F.greatest(F.lit(1), F.ceil(unique_bytes / band_bytes))


def cost_shuffle(size, scan_mb_s, shuffle_mb_s, tasks):
    """One reading and one write and read of the shuffle, over so many tasks."""
    mb = size / 2**20
    return (mb / scan_mb_s + 2 * mb / shuffle_mb_s) / tasks


def choose_mover(unique_bytes: int, chunk: int, memory: int, bandwidth: float, reads_per_s: float, tasks: int = 1, share: float = 0.6) -> tuple[str, float]:
    """The cheapest way by the model: memory if it fits, else positioned reads, passes or (with several tasks) the shuffle."""
    if unique_bytes <= memory * share:
        return "memory", cost_multipass(unique_bytes, 1, bandwidth)
    options = {
        "per_chunk": cost_per_chunk(unique_bytes, chunk, reads_per_s),
        "multipass": cost_multipass(unique_bytes, passes(unique_bytes, memory * share), bandwidth),
    }
    if tasks > 1:
        options["shuffle"] = cost_shuffle(unique_bytes, bandwidth / 2**20, bandwidth / 2**20, tasks)
    best = min(options, key=options.get)
    return best, options[best]
